"""Registered queries of the mining engine and the SQL that checks them."""
