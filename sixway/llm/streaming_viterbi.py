"""SentencePiece encoding by a streaming Viterbi search, and decoding.

The best segmentation of a text maximises the sum of its pieces' scores. Only the last
``longest`` positions can still begin a piece, so the search keeps those, and commits ids
as soon as the back pointers of all of them lead through one boundary. What lies before
that boundary can't change any more and is forgotten.

Where no piece of the vocabulary goes on from other characters to a word mark, all paths
meet where a word begins, so the window commits everything there. So it does at a line
break, if line breaks have no piece, and at a punctuation mark after a letter, if no piece
holds the two. What the window committed between two such boundaries is remembered up to
a length (a bounded memory for each worker), so a word goes through the window once.

Characters without a piece cost a fixed penalty below the worst score and become one byte
piece for each of their UTF-8 bytes. White space is never dropped or normalised: the
vocabularies in use have an identity normaliser, anything else is refused.

Defined results: a null or empty text has no ids; of equally good segmentations the one
whose last piece is longest wins, at every position; a word mark (U+2581) in a text
decodes to a blank, so that text's ``round_trip`` is false; equal texts get equal ids;
repeated rows and other columns don't matter.
"""

from __future__ import annotations

import re
import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .recent import Recent

MARK = "▁"
UNKNOWN_PENALTY = 10.0
_NEVER = float("-inf")
CACHE_WORDS, WORD_LIMIT = 110_000, 40
MARKS = ".,;:!?|"


class Vocabulary:
    """Pieces of a SentencePiece model file, with all their prefixes for the search."""

    def __init__(self, path: str):
        from sentencepiece import SentencePieceProcessor

        sp = SentencePieceProcessor(model_file=path)
        probe = "A ﬁ  ½\tz "
        if sp.normalize(probe) != MARK + probe.replace(" ", MARK):
            raise ValueError("only vocabularies with an identity normaliser and a leading word mark are supported")
        n = sp.vocab_size()
        names = [sp.id_to_piece(i) for i in range(n)]
        plain = [i for i in range(n) if not (sp.is_byte(i) or sp.is_control(i) or sp.is_unknown(i) or sp.is_unused(i))]
        # a node of the tree of pieces: nodes by next character, the piece that ends here or -1, its score
        leaf: dict[str, tuple] = {}
        below: dict[str, dict[str, tuple]] = {"": {}}
        ids = {names[i]: i for i in plain}
        prefixes = {names[i][:k] for i in plain for k in range(1, len(names[i]) + 1)}
        for text in sorted(prefixes, key=len, reverse=True):
            i = ids.get(text, -1)
            below.setdefault(text[:-1], {})[text[-1]] = (below.pop(text, leaf), i, sp.get_score(i) if i >= 0 else 0.0)
        self.root = below[""]
        self.longest = max(len(names[i]) for i in plain)
        self.unknown = min(sp.get_score(i) for i in plain) - UNKNOWN_PENALTY
        self.bytes = [0] * 256
        self.byte_of = {}
        for i in range(n):
            if sp.is_byte(i):
                self.bytes[int(names[i][3:5], 16)] = i
                self.byte_of[i] = int(names[i][3:5], 16)
        self.names = ["" if sp.is_control(i) else names[i] for i in range(n)]
        self.is_byte = np.zeros(n, bool)
        self.is_byte[list(self.byte_of)] = True
        self.words_stand_alone = all(MARK not in names[i].lstrip(MARK) for i in plain) and not any("\n" in names[i] for i in plain)
        inside = {n[k : k + 2] for n in (names[i] for i in plain) for k in range(len(n) - 1)}
        self.marks_stand_alone = frozenset(m for m in MARKS if not any(x[0].isalpha() and x[1] == m for x in inside))

    def entry(self, text: str) -> tuple[int, float] | None:
        """Piece and score of a text, -1 for a mere prefix of pieces, None for anything else."""
        node: tuple = (self.root, -1, 0.0)
        for c in text:
            node = node[0].get(c)
            if node is None:
                return None
        return node[1], node[2]

    def byte_ids(self, char: str) -> list[int]:
        return [self.bytes[b] for b in char.encode("utf-8", "surrogatepass")]


class StreamingViterbi:
    """Feed characters in any portions; ids come out as soon as they are certain."""

    def __init__(self, vocab: Vocabulary):
        self.vocab = vocab
        self.step = 4 * vocab.longest
        self.held = 0  # most characters that were ever held
        self.fed = 0  # characters that went through the window
        self._forget()

    def _forget(self) -> None:
        self.text = ""  # from the last committed boundary on
        self.best = [0.0]  # best score up to each position of the window
        self.back = [-1]  # where the last piece on that path begins
        self.piece = [-1]  # and its id, or -1 for bytes
        self.next = 0  # first start not yet searched

    def feed(self, more: str, boundary: bool = False) -> list[int]:
        """Ids that became certain with ``more``.

        ``boundary`` says that no piece goes on beyond it, as at the end of a text or of a
        word that stands alone: all paths meet there, so everything is committed.
        """
        out: list[int] = []
        for i in range(0, len(more), self.step):
            part = more[i : i + self.step] if len(more) > self.step else more
            size = len(part)
            self.text = self.text + part if self.text else part
            self.best += [_NEVER] * size
            self.back += [-1] * size
            self.piece += [-1] * size
            self.fed += size
            if len(self.text) > self.held:
                self.held = len(self.text)
            if len(self.text) >= 3 * self.vocab.longest:
                self._search(len(self.text) - self.vocab.longest + 1)
                out += self._commit()
        if boundary:
            self._search(len(self.text))
            out += self._ids(len(self.text))
            self._forget()
        return out

    def _search(self, stop: int) -> None:
        """Extend every path that ends before ``stop`` by all pieces of the vocabulary."""
        text, best, back, piece, root, unknown = self.text, self.best, self.back, self.piece, self.vocab.root, self.vocab.unknown
        size = len(text)
        for i in range(self.next, stop):
            here = best[i]
            if here == _NEVER:
                continue
            node = root.get(text[i])
            j = i + 1
            if (node is None or node[1] < 0) and here + unknown > best[j]:
                best[j], back[j], piece[j] = here + unknown, i, -1
            while node is not None:
                following, k, gain = node
                if k >= 0:
                    gain += here
                    if gain > best[j]:
                        best[j] = gain
                        back[j] = i
                        piece[j] = k
                if j == size:
                    break
                node = following.get(text[j])
                j += 1
        self.next = max(self.next, stop)

    def _ids(self, end: int) -> list[int]:
        """Ids of the best path up to a position of the window."""
        out: list[int] = []
        while end > 0:
            start, k = self.back[end], self.piece[end]
            if k >= 0:
                out.append(k)
            else:
                out.extend(reversed(self.vocab.byte_ids(self.text[start:end])))
            end = start
        out.reverse()
        return out

    def _commit(self) -> list[int]:
        """Follow all surviving paths back to where they meet; ids before that are certain."""
        live = {j for j in range(self.next, len(self.text) + 1) if self.best[j] != _NEVER}
        while len(live) > 1:
            top = max(live)
            live.remove(top)
            live.add(self.back[top])
        boundary = live.pop() if live else 0
        if boundary <= 0:
            return []
        out, base = self._ids(boundary), self.best[boundary]
        self.text = self.text[boundary:]
        self.best = [s - base for s in self.best[boundary:]]
        self.back = [s - boundary if s >= boundary else -1 for s in self.back[boundary:]]
        self.piece = self.piece[boundary:]
        self.next -= boundary
        return out


class Codec:
    """Whole texts to ids and back."""

    def __init__(self, path: str):
        self.vocab = Vocabulary(path)
        self.search = StreamingViterbi(self.vocab)
        self.words = Recent(CACHE_WORDS)
        self.runs = re.compile(" *[^ ]+| +").findall
        self.line_break = self._through("\n")
        self.mark_ids = {m: self._through(m) for m in self.vocab.marks_stand_alone}

    def _through(self, text: str) -> bytes:
        ids = self.search.feed(text.replace(" ", MARK), boundary=True)
        return struct.pack(f"<{len(ids)}i", *ids)

    def _look(self, key: str) -> bytes:
        """Ids of a word: keyed by itself after one blank, behind a line break at a line's start, or with its blanks."""
        got = self.words.young.get(key)
        if got is None:
            got = self.words.seldom(key)
        if got is None:
            if key[-1:] in self.mark_ids and key[-2:-1].isalpha():
                got = self._look(key[:-1]) + self.mark_ids[key[-1]]
            else:
                got = self._through(key[1:] if key[:1] == "\n" else key if key[:1] == " " else " " + key)
            if len(key) <= WORD_LIMIT:
                self.words.put(key, got)
        return got

    def encode(self, text: str) -> bytes:
        """Packed 32-bit ids of a whole text."""
        if not text:
            return b""
        if not self.vocab.words_stand_alone or MARK in text:
            return self._through(" " + text)
        self.words.settle()
        known, look, out = self.words.young.get, self._look, []
        for n, line in enumerate(text.split("\n")):
            if n:
                out.append(self.line_break)
                if not line:
                    continue
            if "  " in line or line[:1] == " " or line[-1:] == " ":
                units = self.runs(line if n else " " + line)
                out += [look("\n" + u if u[0] != " " else u if u[:2] in ("  ", " ") else u[1:]) for u in units]
                continue
            words = line.split(" ")
            got = list(map(known, words))
            if n:
                got[0] = look("\n" + words[0])
            if None in got:
                for i, ids in enumerate(got):
                    if ids is None:
                        got[i] = look(words[i])
            out += got
        return b"".join(out)

    def decode(self, ids: np.ndarray) -> str:
        """The text of ids; runs of byte pieces are read as UTF-8."""
        names = self.vocab.names
        if not self.vocab.is_byte[ids].any():
            text = "".join([names[i] for i in ids.tolist()])
        else:
            out, run = [], bytearray()
            for i in ids.tolist():
                b = self.vocab.byte_of.get(i)
                if b is not None:
                    run.append(b)
                    continue
                if run:
                    out.append(run.decode("utf-8", "replace"))
                    run = bytearray()
                out.append(names[i])
            text = "".join(out) + run.decode("utf-8", "replace")
        text = text.replace(MARK, " ")
        return text[1:] if text[:1] == " " else text


_CODECS: dict[str, Codec] = {}


def codec(path: str) -> Codec:
    """The codec of this worker process; it stays for later tasks."""
    if path not in _CODECS:
        _CODECS[path] = Codec(path)
    return _CODECS[path]


SCHEMA = "doc_id long, n_ids long, ids_crc32 long, round_trip boolean, ids array<int>"


def encode_documents(docs: DataFrame, model: str) -> DataFrame:
    """Ids of every whole text of ``docs`` (doc_id, text), their checksum, and whether they decode to the text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = codec(model)
        for batch in batches:
            for i in range(0, batch.num_rows, 512):
                part = batch.slice(i, 512)
                packed, sums, same = [], [], []
                for item in part.column(1):
                    text = item.as_py() or ""
                    raw = c.encode(text)
                    packed.append(raw)
                    sums.append(zlib.crc32(raw))
                    same.append(c.decode(np.frombuffer(raw, "<i4")) == text)
                sizes = np.array([len(p) // 4 for p in packed], np.int64)
                ids = pa.ListArray.from_arrays(pa.array(np.concatenate(([0], np.cumsum(sizes))).astype(np.int32)), pa.array(np.frombuffer(b"".join(packed), "<i4")))
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(sizes), pa.array(sums, pa.int64()), pa.array(same, pa.bool_()), ids], names=["doc_id", "n_ids", "ids_crc32", "round_trip", "ids"])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, SCHEMA)
