"""Token-id output: independent zstandard frames with a trailing seek table.

A file holds, in this order:

* data frames: each one a complete zstandard frame over a fixed number of token ids
  (unsigned little-endian, 2 or 4 bytes each); frames don't depend on one another;
* one skippable frame with the document table: id width, then for each document its
  id and the position of its first token in the file;
* one skippable frame with the seek table in the public seekable layout: for each data
  frame its compressed size, its raw size and the low 32 bits of the XXH64 of its raw
  bytes, then a footer with the number of frames and a magic number.

A plain decompressor skips both tables and yields all ids. A reader of one document
opens the footer, finds the document's position, reads the frames that cover it and
checks their sums. Files hold ascending ranges of doc_id, so the ids of all documents
before one are the sizes of earlier files plus its own position.

Defined results: a null text is an empty document, which still gets the end id;
repeated rows are written as often as they come, side by side; an empty table writes
no file; the string of an added token in a text becomes that token's id, as the library has
it (``ordinary`` reads it as text instead); other columns are ignored.
"""

from __future__ import annotations

import os
import struct
import zlib
from collections.abc import Iterator
from dataclasses import dataclass
from pathlib import PurePosixPath

import numpy as np
import pyarrow as pa
import xxhash
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .recent import Recent
from .shared import new_folder, open_shared, rename_shared

#: Fixed values of the public frame formats.
SKIPPABLE_INDEX, SKIPPABLE_SEEK, SEEK_FOOTER = 0x184D2A50, 0x184D2A5E, 0x8F92EAB1
FRAME_IDS = 1 << 16
CACHE_UNITS, CACHE_PIECES = 340_000, 60_000
#: Fixed alphabet of byte-level vocabularies: printable bytes stand for themselves, the rest follow from 256 on.
PRINTABLE = [*range(33, 127), *range(161, 173), *range(174, 256)]
#: Characters that a byte-level cut takes as one run; without the apostrophe, which can begin a piece of its own.
MARKS = ".,;:!?|#*$%&<>"
LATIN = "\u0250"
WRITTEN = {b: chr(256 + k) for k, b in enumerate(b for b in range(256) if b not in PRINTABLE)}
BLANK = WRITTEN[32]
LINE = "\n\n"


class Units(dict):
    """Ids of a blank and what stands up to the next blank: the young generation of a bounded memory.

    A word that isn't held is taken from the old generation or made when it is asked for, so
    a text is one pass over its words.
    """

    def __init__(self, old: dict[str, bytes], make):
        super().__init__()
        self.old, self.make = old, make

    def __missing__(self, word: str) -> bytes:
        self[word] = found = self.old.get(word) or self.make(word)
        return found


class Written(dict):
    """The byte alphabet's text of each character."""

    def __missing__(self, char: str) -> str:
        self[char] = found = char.encode().decode("latin-1").translate(WRITTEN)
        return found


class UnitEncoder:
    """Whole texts to ids by the tokenizers library, with a bounded memory of units.

    Byte-level pre-tokenisation never joins what stands before a run of white space with
    the run, nor a single blank with anything but the word after it. So a text whose white
    space comes in runs of at most two may be cut before every blank, and at line breaks
    that stand alone; each distinct piece is encoded once. Any other text, and every text that holds the string of an
    added token, goes to the library in one piece.
    """

    def __init__(self, path: str, ordinary: bool = False):
        import re

        from tokenizers import Tokenizer

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        self.tok = Tokenizer.from_file(path)
        self.tok.encode_special_tokens = ordinary
        added = [t.content for t in self.tok.get_added_tokens_decoder().values() if not (ordinary and t.special)]
        self.added = re.compile("|".join(map(re.escape, added))).search if added else None
        self.width = 2 if self.tok.get_vocab_size() <= 1 << 16 else 4
        self.kind = f"<u{self.width}"
        self.packers = [struct.Struct(f"<{n}{'H' if self.width == 2 else 'I'}").pack for n in range(32)]
        self.split = self.tok.pre_tokenizer.pre_tokenize_str
        self.merge = self.tok.model.tokenize
        self.units = Units({}, self._word)
        self.pieces = Recent(CACHE_PIECES)
        self.written = Written().__getitem__
        self.line_break = self._ids(WRITTEN[10])
        self.long_runs = re.compile(r"\s\s\s|\s\s\Z").search
        self.lone_breaks = re.compile(r"\n(?<=\S\n)(?=\S)").sub

    def _ids(self, piece: str) -> bytes:
        """Ids of one piece, in the byte alphabet."""
        ids = [t.id for t in self.merge(piece)]
        n = len(ids)
        return self.packers[n](*ids) if n < len(self.packers) else np.array(ids, self.kind).tobytes()

    def _piece(self, piece: str) -> bytes:
        """The same from memory, for pieces other than words."""
        got = self.pieces.young.get(piece)
        if got is None:
            got = self.pieces.seldom(piece)
        if got is None:
            got = self._ids(piece)
            self.pieces.put(piece, got)
        return got

    def _cut(self, text: str) -> list[str]:
        """What stands between blanks; a word after a line break that stands alone comes behind ``LINE``.

        After a blank no word begins so, since that would be a run of three.
        """
        return (self.lone_breaks(" " + LINE, text) if "\n" in text else text).split(" ")

    def _start(self, word: str) -> bytes:
        """Ids of a line break and the word after it."""
        base = word.rstrip(MARKS)
        if base.isalpha() and (base.isascii() or max(base) < LATIN):
            ids = self.line_break + self._ids(base if base.isascii() else "".join(map(self.written, base)))
            return ids if base == word else ids + self._piece(word[len(base) :])
        return self.line_break + b"".join([self._piece(piece) for piece, _ in self.split(word)])

    def _word(self, word: str) -> bytes:
        """Ids of a blank and what stands up to the next blank."""
        if word[:2] == LINE:
            return self._start(word[2:])
        # a blank and Latin letters are one piece, and so is a run of marks after them
        base = word.rstrip(MARKS)
        if base.isalpha():
            if base is not word and base != word:
                if base.isascii() or max(base) < LATIN:
                    return self.units[base] + self._piece(word[len(base) :])
            elif word.isascii():
                return self._ids(BLANK + word)
            elif max(word) < LATIN:
                return self._ids(BLANK + "".join(map(self.written, word)))
        return b"".join([self._piece(piece) for piece, _ in self.split(" " + word)])

    def encode(self, text: str) -> bytes:
        if not text:
            return b""
        if self.long_runs(text) or (self.added and self.added(text)):
            return np.array(self.tok.encode(text, add_special_tokens=False).ids, self.kind).tobytes()
        if len(self.units) >= CACHE_UNITS:
            self.units.old = {}
            self.units = Units(self.units, self._word)
        self.pieces.settle()
        words = self._cut(text)
        # the first word has no blank before it
        words[0], first = "", words[0]
        out = list(map(self.units.__getitem__, words))
        out[0] = b"".join([self._piece(piece) for piece, _ in self.split(first)]) if first else b""
        return b"".join(out)


_ENCODERS: dict[tuple[str, bool], UnitEncoder] = {}


def encoder(path: str, ordinary: bool = False) -> UnitEncoder:
    """The encoder of this worker process; it stays for later tasks."""
    if (path, ordinary) not in _ENCODERS:
        _ENCODERS[path, ordinary] = UnitEncoder(path, ordinary)
    return _ENCODERS[path, ordinary]


class FrameWriter:
    """Appends documents to one file; holds at most one frame and the document table."""

    def __init__(self, sink, width: int, frame_ids: int = FRAME_IDS, level: int = 3):
        self.sink, self.width, self.limit = sink, width, frame_ids * width
        self.pack = zstandard.ZstdCompressor(level=level, write_checksum=True)
        self.held = bytearray()
        self.frames: list[tuple[int, int, int]] = []
        self.ids: list[int] = []
        self.starts: list[int] = []
        self.written = 0

    def add(self, doc_id: int, ids: bytes) -> None:
        self.ids.append(doc_id)
        self.starts.append(self.written)
        self.written += len(ids) // self.width
        self.held += ids
        while len(self.held) >= self.limit:
            self._flush(self.limit)

    def _flush(self, size: int) -> None:
        raw = bytes(self.held[:size])
        del self.held[:size]
        frame = self.pack.compress(raw)
        self.frames.append((len(frame), len(raw), xxhash.xxh64_intdigest(raw) & 0xFFFFFFFF))
        self.sink.write(frame)

    def close(self) -> None:
        if self.held:
            self._flush(len(self.held))
        table = struct.pack("<IQ", self.width, len(self.ids)) + np.array(self.ids, "<i8").tobytes() + np.array([*self.starts, self.written], "<u8").tobytes()
        table = zstandard.ZstdCompressor(level=3).compress(table)
        self.sink.write(struct.pack("<II", SKIPPABLE_INDEX, len(table) + 4) + table + struct.pack("<I", len(table)))
        seek = b"".join(struct.pack("<III", *f) for f in self.frames) + struct.pack("<IBI", len(self.frames), 0x80, SEEK_FOOTER)
        self.sink.write(struct.pack("<II", SKIPPABLE_SEEK, len(seek)) + seek)


class FrameReader:
    """Random access to the documents of one file; only covering frames are decompressed."""

    def __init__(self, source):
        self.source = source
        source.seek(0, 2)
        size = source.tell()
        source.seek(size - 9)
        n, _, magic = struct.unpack("<IBI", source.read(9))
        if magic != SEEK_FOOTER:
            raise ValueError("the seek table's footer is missing")
        begin = size - 9 - 12 * n
        source.seek(begin)
        entries = np.frombuffer(source.read(12 * n), "<u4").reshape(n, 3).astype(np.int64)
        self.sums = entries[:, 2]
        self.at = np.concatenate(([0], np.cumsum(entries[:, 0])))
        self.raw = np.concatenate(([0], np.cumsum(entries[:, 1])))
        source.seek(begin - 8 - 4)
        (packed,) = struct.unpack("<I", source.read(4))
        source.seek(begin - 8 - 4 - packed)
        table = zstandard.ZstdDecompressor().decompress(source.read(packed))
        self.width, docs = struct.unpack_from("<IQ", table)
        self.doc_ids = np.frombuffer(table, "<i8", docs, 12)
        self.starts = np.frombuffer(table, "<u8", docs + 1, 12 + 8 * docs).astype(np.int64)
        self.open = zstandard.ZstdDecompressor()
        self.kept: tuple[int, bytes] = (-1, b"")

    def frame(self, k: int) -> bytes:
        """Raw bytes of one frame, checked against its sum."""
        if self.kept[0] != k:
            self.source.seek(int(self.at[k]))
            raw = self.open.decompress(self.source.read(int(self.at[k + 1] - self.at[k])), max_output_size=int(self.raw[k + 1] - self.raw[k]))
            if xxhash.xxh64_intdigest(raw) & 0xFFFFFFFF != self.sums[k]:
                raise ValueError(f"frame {k} doesn't match its checksum")
            self.kept = (k, raw)
        return self.kept[1]

    def document(self, k: int) -> np.ndarray:
        """Ids of the ``k``-th document of the file, its end id included."""
        low, high = int(self.starts[k]) * self.width, int(self.starts[k + 1]) * self.width
        out, f = [], int(np.searchsorted(self.raw, low, "right")) - 1
        while low < high:
            raw, base = self.frame(f), int(self.raw[f])
            stop = min(high, int(self.raw[f + 1]))
            out.append(raw[low - base : stop - base])
            low, f = stop, f + 1
        return np.frombuffer(b"".join(out), f"<u{self.width}").astype("<u4")


@dataclass(frozen=True)
class TokenFiles:
    """Folder of the files and one (name, documents, ids before it) for each, ascending in doc_id."""

    folder: str
    files: tuple[tuple[str, int, int], ...]


def encode_ids(docs: DataFrame, tokenizer: str, end_id: int | None, ordinary: bool = False) -> DataFrame:
    """doc_id and packed ids of every whole text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = encoder(tokenizer, ordinary)
        end = b"" if end_id is None else np.array([end_id], enc.kind).tobytes()
        for batch in batches:
            for i in range(0, batch.num_rows, 512):
                part = batch.slice(i, 512)
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array([enc.encode(t.as_py()) + end for t in part.column(1)], pa.binary())], names=["doc_id", "ids"])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, "doc_id long, ids binary")


def write_token_files(docs: DataFrame, tokenizer: str, end_id: int | None = None, folder: str | None = None, rows_per_file: int = 20_000, frame_ids: int = FRAME_IDS, ordinary: bool = False) -> TokenFiles:
    """Encode ``docs`` and write files of ascending, disjoint doc_id ranges.

    Cut points come from quantiles of doc_id alone, a scan of one column, so texts are
    encoded once and only packed ids are shuffled. A file is written under the name of its
    attempt and renamed when whole; a task that runs again writes the same bytes.
    """
    spark: SparkSession = docs.sparkSession
    folder = folder or new_folder(spark, "tokens")
    size = docs.select("doc_id").count()
    if not size:
        return TokenFiles(folder, ())
    parts = -(-size // rows_per_file)
    cuts = sorted(set(docs.select(F.percentile_approx(F.col("doc_id").cast("long"), [k / parts for k in range(1, parts)], 100 * parts)).first()[0] or [])) if parts > 1 else []

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bounds = np.array(cuts, np.int64)
        for batch in batches:
            ids = batch.column(0).fill_null(-(1 << 63))
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(np.searchsorted(bounds, ids.to_numpy(zero_copy_only=False), "left").astype(np.int32))], names=["doc_id", "ids", "part"])

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        width = encoder(tokenizer, ordinary).width
        attempt = TaskContext.get().taskAttemptId()
        done: list[tuple[int, str, int, int]] = []
        sink = writer = None
        now = None

        def finish() -> None:
            writer.close()
            sink.close()
            name = f"ids-{now:06d}.zst"
            rename_shared(f"{folder}/.{name}-{attempt}", f"{folder}/{name}")
            done.append((now, name, len(writer.ids), writer.written))

        for batch in batches:
            for part, doc_id, ids in zip(batch.column(2).to_pylist(), batch.column(0).to_pylist(), batch.column(1)):
                if part != now:
                    if writer:
                        finish()
                    now = part
                    sink = open_shared(f"{folder}/.ids-{now:06d}.zst-{attempt}", "wb")
                    writer = FrameWriter(sink, width, frame_ids)
                writer.add(-(1 << 63) if doc_id is None else doc_id, ids.as_py())
        if writer:
            finish()
        yield pa.RecordBatch.from_arrays([pa.array([d[k] for d in done], t) for k, t in enumerate((pa.int32(), pa.string(), pa.int64(), pa.int64()))], names=["part", "file", "docs", "ids"])

    placed = encode_ids(docs, tokenizer, end_id, ordinary).mapInArrow(place, "doc_id long, ids binary, part int")
    made = placed.repartitionById(len(cuts) + 1, F.col("part")).sortWithinPartitions("part", "doc_id").mapInArrow(write, "part int, file string, docs long, ids long")
    before, files = 0, []
    for r in sorted(made.collect()):  # one row for each file
        files.append((r["file"], r["docs"], before))
        before += r["ids"]
    return TokenFiles(folder, tuple(files))


def read_token_files(spark: SparkSession, files: TokenFiles) -> DataFrame:
    """doc_id, start, n_tokens and ids_crc32 of every document, read back from the files."""
    listed = spark.createDataFrame([(f"{files.folder}/{PurePosixPath(name)}", before) for name, _, before in files.files], "file string, before long")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for path, before in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                with open_shared(path, "rb") as source:
                    reader = FrameReader(source)
                    n = len(reader.doc_ids)
                    for i in range(0, n, 4096):
                        j = min(n, i + 4096)
                        sums = [zlib.crc32(reader.document(k).tobytes()) for k in range(i, j)]
                        ids = pa.array([None if d == -(1 << 63) else d for d in reader.doc_ids[i:j].tolist()], pa.int64())
                        yield pa.RecordBatch.from_arrays([ids, pa.array(reader.starts[i:j] + before), pa.array(np.diff(reader.starts[i : j + 1])), pa.array(sums, pa.int64())], names=["doc_id", "start", "n_tokens", "ids_crc32"])

    return listed.repartition(max(1, len(files.files)), "file").mapInArrow(run, "doc_id long, start long, n_tokens long, ids_crc32 long")
