"""Quality rules: base counts of whole texts and a verdict by compression bands.

Each document is compressed with zstandard as a whole and in fixed chunks. The
ratio raw / compressed has to stay inside a band that depends on the length:
a ratio above the band means that the text repeats itself, below it that the
text can't be compressed, like random letters or encoded data. A chunk outside
its band counts against the document only if such chunks hold more than a given
share of its bytes, so one table or one licence in a long text doesn't matter.

The limits are calibrated on prose of alphabetic languages; other material (code, scripts
of several bytes a letter) needs its own ``Bands``.

Defined results: a null or empty text has no words and fails the base rules; a
text shorter than the smallest band limit is not judged by compression; repeated
rows are judged one by one and equal texts get equal verdicts.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .textbytes import sliced_words

_SYMBOL = np.zeros(256, bool)
_SYMBOL[[ord(c) for c in "#*$%&|<>"]] = True

SCHEMA = (
    "doc_id long, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, "
    "base_failed boolean, kept boolean, ratio double, bad_chunk_share double, reason string"
)


@dataclass(frozen=True)
class Band:
    """Texts from ``at_least`` bytes on, up to the next band, keep ratios in [low, high]."""

    at_least: int
    low: float
    high: float


#: Limits for zstandard level 1, by length in bytes. Running prose of alphabetic languages gains
#: with its length: its ratios lie within 1.3..1.7 at 256 bytes, 1.6..2.05 at 1 KB, 2.05..2.3 at
#: 4 KB and 2.2..2.45 from 12 KB on. The upper limits stand just above that, so word tables,
#: symbol noise and repeated phrases go; the lower ones stand an eighth below it, where base-64
#: data (1.3 at any length) and, with growing length, random letters and digits end.
DOCUMENT_BANDS = (
    Band(256, 1.15, 2.05), Band(384, 1.25, 2.05), Band(512, 1.30, 2.05), Band(768, 1.40, 2.06), Band(1024, 1.46, 2.10), Band(1536, 1.58, 2.19),
    Band(2048, 1.66, 2.22), Band(3072, 1.74, 2.27), Band(4096, 1.82, 2.34), Band(6144, 1.88, 2.37), Band(8192, 1.94, 2.43), Band(12288, 1.96, 2.47),
    Band(65536, 1.96, 2.58),
)
CHUNK_BANDS = (Band(1024, 1.40, 2.25), Band(2048, 1.50, 2.32), Band(4096, 1.60, 2.42))


@dataclass(frozen=True)
class Bands:
    document: tuple[Band, ...] = DOCUMENT_BANDS
    chunk: tuple[Band, ...] = CHUNK_BANDS
    chunk_bytes: int = 4096
    bad_share: float = 0.5
    level: int = 1


def outside(size: int, packed: int, bands: tuple[Band, ...]) -> str:
    """'' inside the band for this size, else 'repetitive' or 'incompressible'."""
    fit = None
    for band in bands:
        if size >= band.at_least:
            fit = band
    if fit is None:
        return ""
    ratio = size / packed
    return "repetitive" if ratio > fit.high else "incompressible" if ratio < fit.low else ""


def verdict(raw: bytes, bands: Bands, pack: zstandard.ZstdCompressor) -> tuple[float, float, str]:
    """Ratio of the whole text, share of bytes in chunks outside their band, and the reason to reject."""
    if not raw:
        return 0.0, 0.0, ""
    packed = len(pack.compress(raw))
    reason = outside(len(raw), packed, bands.document)
    bad = 0
    if len(raw) > bands.chunk_bytes:
        view = memoryview(raw)
        for i in range(0, len(raw), bands.chunk_bytes):
            part = view[i : i + bands.chunk_bytes]
            if outside(len(part), len(pack.compress(part)), bands.chunk):
                bad += len(part)
    share = bad / len(raw)
    return len(raw) / packed, share, reason or ("chunks" if share > bands.bad_share else "")


def _line_repeats(words, n_docs: int) -> np.ndarray:
    """Per document, lines with a word that equal an earlier line."""
    raw, offs = words.raw, words.offs
    breaks = np.flatnonzero(raw == 10)
    start = np.unique(np.concatenate((offs[:-1], breaks + 1)))
    start = start[start < len(raw)]
    if not len(start):
        return np.zeros(n_docs, np.int64)
    doc = np.searchsorted(offs[:-1], start, "right") - 1
    nxt = np.append(start[1:], len(raw))
    end = np.minimum(nxt, offs[doc + 1])
    end = end - ((end > start) & (raw[end - 1] == 10))
    filled = np.searchsorted(words.start, end) > np.searchsorted(words.start, start)
    start, end, doc = start[filled], end[filled], doc[filled]
    hashes = words.span_hash(start, end)
    order = np.lexsort((hashes, doc))
    same = np.zeros(len(order), bool)
    same[1:] = (hashes[order][1:] == hashes[order][:-1]) & (doc[order][1:] == doc[order][:-1])
    return np.bincount(doc[order][same], minlength=n_docs).astype(np.int64)


def _repeat_words(words, n_docs: int, k: int = 3) -> np.ndarray:
    """Per document, words that lie in a ``k``-word window found at least twice in the document."""
    at, hashes = words.windows(k)
    if not len(at):
        return np.zeros(n_docs, np.int64)
    doc = words.doc[at]
    order = np.lexsort((hashes, doc))
    h, d = hashes[order], doc[order]
    same = (h[1:] == h[:-1]) & (d[1:] == d[:-1])
    twice = np.zeros(len(h), bool)
    twice[1:] |= same
    twice[:-1] |= same
    covered = np.zeros(len(words.hash), bool)
    hits = at[order][twice]
    for j in range(k):
        covered[hits + j] = True
    return np.bincount(words.doc[covered], minlength=n_docs).astype(np.int64)


def judge(column: pa.Array, bands: Bands) -> dict[str, list]:
    """All result columns but the id, for a column of texts."""
    pack = zstandard.ZstdCompressor(level=bands.level)
    out: dict[str, list] = {k: [] for k in ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "ratio", "bad_chunk_share", "reason")}
    for _, words in sliced_words(column, fold_case=False):
        raw, offs, n = words.raw, words.offs, len(words.count)
        per_doc = lambda flags: np.diff(np.concatenate(([0], np.cumsum(flags)))[offs])
        n_words = words.count
        chars = per_doc(((raw & 0xC0) != 0x80) & ~words.blank)
        symbols = per_doc(_SYMBOL[raw])
        repeats = _repeat_words(words, n)
        failed = (n_words < 50) | (100 * repeats > 50 * n_words)
        found = [verdict(raw[offs[d] : offs[d + 1]].tobytes(), bands, pack) for d in range(n)]
        for name, values in (("n_words", n_words), ("word_chars", chars), ("n_symbols", symbols), ("n_dup_lines", _line_repeats(words, n)), ("n_repeat_words", repeats), ("base_failed", failed)):
            out[name].extend(values.tolist())
        for bad, (ratio, share, reason) in zip(failed.tolist(), found):
            out["kept"].append(not bad and not reason)
            out["ratio"].append(ratio)
            out["bad_chunk_share"].append(share)
            out["reason"].append("base" if bad else reason)
    return out


def quality_bands(docs: DataFrame, bands: Bands = Bands()) -> DataFrame:
    """One row per row of ``docs`` (doc_id, text, anything else): counts, ratios and verdict."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = judge(batch.column(1), bands)
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(v, {"base_failed": pa.bool_(), "kept": pa.bool_(), "ratio": pa.float64(), "bad_chunk_share": pa.float64(), "reason": pa.string()}.get(k, pa.int64())) for k, v in found.items())], names=["doc_id", *found])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, SCHEMA)
