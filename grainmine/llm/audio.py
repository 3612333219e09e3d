"""Telephony audio columns: mu-law, A-law and IMA ADPCM in RIFF containers, expanded to PCM and resampled.

Companded bytes are expanded by 256-entry tables built from their rule; ADPCM blocks are decoded with numpy, the
blocks of many files side by side.  PCM leaves as 16-bit samples at the wanted rate.  A text's bytes are stored as
they are in one of the three formats, told by their checksum; a 64-byte unit is one ADPCM block or 64 companded samples.

Defined results: a null payload counts as empty; an empty one is padded to one 64-byte unit; a broken container
raises ValueError in the functions and gives nulls in ``to_pcm``.  Each row stands for itself: repeated rows give
repeated rows, equal texts equal values; long texts are stored whole (their ADPCM blocks are decoded in parts); extra
columns are ignored; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from grainmine.llm.common import map_batches

UNIT = 64
#: Format tags of the container.
PCM, ALAW, MULAW, IMA = 1, 6, 7, 0x11
#: (name, tag, bits, block) of the formats that texts are stored in.
FORMS = (("mulaw", MULAW, 8, 1), ("alaw", ALAW, 8, 1), ("ima", IMA, 4, UNIT))
#: ADPCM blocks decoded side by side, and bytes of texts whose files are expanded together: they bound memory alone.
BLOCKS_AT_ONCE = 65_536
RUN_BYTES = 1 << 22
#: IMA index adjustments by code.
IMA_MOVES = np.array([-1, -1, -1, -1, 2, 4, 6, 8], dtype=np.int64)
#: IMA step sizes.
IMA_STEPS = np.array([
    7, 8, 9, 10, 11, 12, 13, 14, 16, 17, 19, 21, 23, 25, 28, 31, 34, 37, 41, 45, 50, 55, 60, 66, 73, 80, 88, 97, 107, 118, 130, 143, 157, 173, 190, 209, 230, 253, 279, 307, 337, 371, 408, 449, 494,
    544, 598, 658, 724, 796, 876, 963, 1060, 1166, 1282, 1411, 1552, 1707, 1878, 2066, 2272, 2499, 2749, 3024, 3327, 3660, 4026, 4428, 4871, 5358, 5894, 6484, 7132, 7845, 8630, 9493, 10442, 11487,
    12635, 13899, 15289, 16818, 18500, 20350, 22385, 24623, 27086, 29794, 32767,
], dtype=np.int64)


def _mulaw_table() -> np.ndarray:
    code = ~np.arange(256) & 0xFF
    size = (((code & 15) << 3) + 132 << (code >> 4 & 7)) - 132
    return np.where(code & 128, -size, size).astype("<i2")


def _alaw_table() -> np.ndarray:
    code = np.arange(256) ^ 0x55
    part, base = code >> 4 & 7, (code & 15) * 16 + 8
    size = np.where(part > 0, base + 256 << np.maximum(part - 1, 0), base)
    return np.where(code & 128, size, -size).astype("<i2")


MULAW_TABLE, ALAW_TABLE = _mulaw_table(), _alaw_table()


def companded(samples: np.ndarray, table: np.ndarray) -> np.ndarray:
    """Nearest code of a table for each 16-bit sample."""
    order = np.argsort(table, kind="stable")
    levels = table[order].astype(np.int64)
    i = np.clip(np.searchsorted(levels, samples), 1, 255)
    return order[np.where(samples - levels[i - 1] <= levels[i] - samples, i - 1, i)].astype(np.uint8)


def decode_ima(data: bytes, block: int) -> np.ndarray:
    """Mono IMA blocks: 4 header bytes (first sample, index), then two codes a byte; the loop runs over places in a block, each step over all blocks."""
    n = len(data) // block
    if n == 0:
        return np.zeros(0, "<i2")
    raw = np.frombuffer(data, np.uint8, n * block).reshape(n, block)
    value = raw[:, :2].copy().view("<i2")[:, 0].astype(np.int64)
    index = np.minimum(raw[:, 2].astype(np.int64), 88)
    codes = np.empty((2 * (block - 4), n), np.uint8)  # one row a place, so that a step reads and writes side by side
    codes[0::2], codes[1::2] = raw[:, 4:].T & 15, raw[:, 4:].T >> 4
    out = np.empty((len(codes) + 1, n), "<i2")
    out[0] = value
    for k, code in enumerate(codes, 1):
        step, c = IMA_STEPS[index], code.astype(np.int64)
        move = (step >> 3) + (step >> 2) * (c & 1) + (step >> 1) * (c >> 1 & 1) + step * (c >> 2 & 1)
        value = np.clip(np.where(c & 8, value - move, value + move), -32768, 32767)
        index = np.clip(index + IMA_MOVES[c & 7], 0, 88)
        out[k] = value
    return out.T.reshape(-1)


def decode_ima_files(payloads: list[bytes], block: int) -> list[np.ndarray]:
    """The samples of each file's blocks, with the blocks of all files decoded together."""
    counts = [len(p) // block for p in payloads]
    whole = b"".join(p[: n * block] for p, n in zip(payloads, counts, strict=True))
    part = BLOCKS_AT_ONCE * block
    samples = np.concatenate([decode_ima(whole[lo : lo + part], block) for lo in range(0, max(len(whole), 1), part)])
    return np.split(samples, np.cumsum(counts[:-1]) * (2 * (block - 4) + 1)) if counts else []


def encode_ima(samples: np.ndarray, block: int = 256) -> bytes:
    """Blocks encoded side by side; the last is padded with its last sample."""
    per = 2 * (block - 4) + 1
    if len(samples) == 0:
        return b""
    n = -(-len(samples) // per)
    x = np.pad(samples.astype(np.int64), (0, n * per - len(samples)), mode="edge").reshape(n, per)
    value, index = x[:, 0].copy(), np.zeros(n, np.int64)
    codes = np.zeros((n, per - 1), np.uint8)
    for k in range(1, per):
        step, gap = IMA_STEPS[index], x[:, k] - value
        c = np.where(gap < 0, 8, 0)
        rest, move = np.abs(gap), step >> 3
        for bit, part in ((4, step), (2, step >> 1), (1, step >> 2)):
            on = rest >= part
            c, rest, move = c + bit * on, rest - part * on, move + part * on
        value = np.clip(np.where(c & 8, value - move, value + move), -32768, 32767)
        index = np.clip(index + IMA_MOVES[c & 7], 0, 88)
        codes[:, k - 1] = c
    out = np.zeros((n, block), np.uint8)
    out[:, :2] = x[:, 0].astype("<i2").view(np.uint8).reshape(n, 2)
    out[:, 4:] = codes[:, 0::2] | codes[:, 1::2] << 4
    return out.tobytes()


def wrap(payload: bytes, tag: int, rate: int, bits: int, block: int) -> bytes:
    """One mono stream in a RIFF container."""
    per = 2 * (block - 4) + 1 if tag == IMA else 1  # samples a block
    form = struct.pack("<HHIIHH", tag, 1, rate, rate * block // per, block, bits)
    facts = b""
    if tag != PCM:
        form += struct.pack("<HH", 2, per) if tag == IMA else struct.pack("<H", 0)
        facts = b"fact" + struct.pack("<II", 4, len(payload) // block * per)
    pad = b"\0" * (len(payload) % 2)
    body = b"WAVEfmt " + struct.pack("<I", len(form)) + form + facts + b"data" + struct.pack("<I", len(payload)) + payload + pad
    return b"RIFF" + struct.pack("<I", len(body)) + body


def unwrap(media: bytes) -> tuple[int, int, int, int, memoryview]:
    """(tag, rate, bits, block, payload) of a container; ValueError if it is not one."""
    if len(media) < 12 or media[:4] != b"RIFF" or media[8:12] != b"WAVE":
        raise ValueError("not a RIFF audio container")
    at, form, view = 12, None, memoryview(media)
    while at + 8 <= len(media):
        name, size = media[at : at + 4], struct.unpack_from("<I", media, at + 4)[0]
        if name == b"fmt ":
            form = struct.unpack_from("<HHIIHH", media, at + 8)
        elif name == b"data":
            if form is None or at + 8 + size > len(media):
                break
            return form[0], form[2], form[5], form[4], view[at + 8 : at + 8 + size]
        at += 8 + size + size % 2
    raise ValueError("no audio data in the container")


def expand(media: bytes) -> tuple[np.ndarray, int]:
    """16-bit samples and their rate."""
    tag, rate, bits, block, data = unwrap(media)
    if tag in (MULAW, ALAW):
        return (MULAW_TABLE if tag == MULAW else ALAW_TABLE)[np.frombuffer(data, np.uint8)], rate
    if tag == IMA:
        return decode_ima(bytes(data), block), rate
    if tag == PCM and bits == 16:
        return np.frombuffer(data, "<i2", len(data) // 2), rate
    raise ValueError(f"format {tag} with {bits} bits is not known")


def expand_files(files: list[bytes]) -> list[tuple[np.ndarray, int]]:
    """As ``expand`` for each file; the ADPCM blocks of all files of one block size are decoded together."""
    adpcm: dict[int, list[int]] = {}
    found: list = []
    for i, media in enumerate(files):
        tag, _, _, block, _ = unwrap(media)
        if tag == IMA:
            adpcm.setdefault(block, []).append(i)
        found.append(None if tag == IMA else expand(media))
    for block, own in adpcm.items():
        heads = [unwrap(files[i]) for i in own]
        for i, head, samples in zip(own, heads, decode_ima_files([bytes(h[4]) for h in heads], block), strict=True):
            found[i] = samples, head[1]
    return found


def resample(samples: np.ndarray, rate: int, to: int) -> np.ndarray:
    """Linear interpolation; an exact doubling stays in integers."""
    if rate == to or len(samples) == 0:
        return samples
    if to == 2 * rate:
        out = np.empty(2 * len(samples), "<i2")
        out[0::2] = samples
        out[1:-1:2] = (samples[:-1].astype(np.int32) + samples[1:]) >> 1
        out[-1] = samples[-1]
        return out
    n = max(1, len(samples) * to // rate)
    return np.rint(np.interp(np.arange(n) * (rate / to), np.arange(len(samples)), samples)).astype("<i2")


def padded(raw: bytes) -> bytes:
    return raw + b"\0" * (max(1, -(-len(raw) // UNIT)) * UNIT - len(raw))


def describe(samples: np.ndarray, rate: int) -> str:
    x = samples.astype(np.int32)
    mean_square = float(np.dot(x.astype(np.float64), x)) / max(len(x), 1)
    crossings = int(np.count_nonzero((x[1:] < 0) != (x[:-1] < 0)))
    peak = int(np.abs(x).max()) if len(x) else 0
    return f"rate={rate};samples={len(x)};rms={mean_square**0.5:.3f};peak={peak};crossings={crossings};pcm_crc32={zlib.crc32(samples.tobytes()):08x}"


def runs(texts: list[bytes], most: int = RUN_BYTES) -> Iterator[list[bytes]]:
    """Texts in order, in runs of at most so many bytes; a longer text is a run of its own."""
    run: list[bytes] = []
    held = 0
    for t in texts:
        if run and held + len(t) > most:
            yield run
            run, held = [], 0
        run.append(t)
        held += len(t)
    if run:
        yield run


def text_file(raw: bytes, rate: int) -> tuple[str, bytes]:
    """Name of the format that a text is stored in, and the file."""
    payload = padded(raw)
    name, tag, bits, block = FORMS[zlib.crc32(payload) % len(FORMS)]
    return name, wrap(payload, tag, rate, bits, block)


def store_text_audio(df: DataFrame, rate: int = 8000, to: int = 16000, keep_media: bool = False) -> DataFrame:
    """Each text as a mu-law, A-law or ADPCM file: written, read back, expanded, resampled and described.  ``keep_media`` adds the file and its PCM."""

    def make():
        def kernel(batch: pa.RecordBatch) -> dict:
            names = ("n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature", "media", "pcm")
            out: dict = {k: [] for k in names}
            for run in runs([value.as_py() or b"" for value in batch.column(1)]):
                files = [text_file(raw, rate) for raw in run]
                for raw, (form, media), (samples, own_rate) in zip(run, files, expand_files([m for _, m in files]), strict=True):
                    back = unwrap(media)[4]
                    pcm = resample(samples, own_rate, to)
                    row = (len(raw), len(back), hashlib.sha256(back).hexdigest(), zlib.crc32(back[-UNIT:]), len(media), hashlib.sha256(media).hexdigest(), f"codec={form};{describe(pcm, to)}", media if keep_media else None, wrap(pcm.tobytes(), PCM, to, 16, 2) if keep_media else None)
                    for k, v in zip(names, row, strict=True):
                        out[k].append(v)
            return out | {"doc_id": batch.column(0)}

        return kernel

    rows = df.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.col("text").cast("binary").alias("text"))
    schema = "doc_id bigint, n_bytes bigint, payload_bytes bigint, payload_sha256 string, tail_crc32 bigint, media_bytes bigint, media_sha256 string, feature string, media binary, pcm binary"
    stored = map_batches(rows, schema, make)
    return stored if keep_media else stored.drop("media", "pcm")


def to_pcm(df: DataFrame, id_col: str, media_col: str, to: int = 16000) -> DataFrame:
    """Files of any known telephony format to 16-bit PCM files at one rate; broken ones give null and the error's text."""

    def make():
        def kernel(batch: pa.RecordBatch) -> dict:
            pcm, errors = [], []
            for value in batch.column(1):
                try:
                    samples, rate = expand(value.as_py() or b"")
                    pcm.append(wrap(resample(samples, rate, to).tobytes(), PCM, to, 16, 2))
                    errors.append(None)
                except ValueError as e:
                    pcm.append(None)
                    errors.append(str(e))
            return {"id": batch.column(0), "pcm": pcm, "error": errors}

        return kernel

    return map_batches(df.select(F.col(id_col).cast("bigint").alias("id"), F.col(media_col).alias("media")), "id bigint, pcm binary, error string", make).withColumnRenamed("id", id_col)
