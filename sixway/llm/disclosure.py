"""Personal data by fixed patterns, and terms that would give it away.

Fixed patterns find protected entities: mail and network addresses, card and telephone
numbers. Terms near them can still disclose an entity after it is masked, if they hardly
occur without it. Over the whole corpus, exact copies counted once, the engine counts the
texts with an entity, with a term, and with the term near the entity. The pointwise mutual
information of term and entity, as a share of the entity's information content, is how
much of the entity the term discloses: 1 if the term never occurs without it. From
``remove_from`` on a term is removed, from ``generalise_from`` on it is replaced by its
kind. A pair needs ``support`` different texts, so chance neighbours don't count.

Texts are counted once however many rows hold them, in the total as well.

Defined results: a null text is empty; equal texts get equal spans; without protected
entities nothing is added; ties in nothing matter, as every span is reported in order of
kind, then start; repeated rows and other columns are carried along.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import attach, drop, stage

#: Fixed patterns of the base kinds.
EMAIL = re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
#: Each try begins where a run of digits begins and takes runs whole, so long runs are read once; matches are the same.
IP = re.compile(r"(?<![0-9])[0-9]++(?:\.[0-9]++){3}")
CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
KINDS = ("email", "ip", "card", "phone")
REMOVED, GENERAL = "term", "general"
_DIGIT = re.compile("[0-9]")
_TERM = re.compile(r"[^\W_]+")
_LOCAL = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-"


@dataclass(frozen=True)
class Disclosure:
    window: int = 8
    support: int = 3
    least_letters: int = 3
    remove_from: float = 0.98
    generalise_from: float = 0.90
    broadcast_terms: int = 200_000
    group_rows: int = 1_000_000
    salts: int = 32


def luhn(digits: str) -> bool:
    """Whether the digits pass the check-sum of card numbers."""
    total = 0
    for k, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        total += d if k % 2 == 0 else (d * 2 - 9 if d > 4 else d * 2)
    return total % 10 == 0


def _mails(text: str) -> list[tuple[int, int]]:
    """Leftmost non-overlapping addresses; each try starts at the run of name characters before an at sign."""
    out, pos = [], 0
    at = text.find("@")
    while at >= 0:
        begin = at
        while begin > pos and text[begin - 1] in _LOCAL:
            begin -= 1
        m = EMAIL.match(text, begin) if begin < at else None
        if m:
            out.append(m.span())
            pos = m.end()
        at = text.find("@", max(pos, at + 1))
    return out


def base_spans(text: str) -> dict[str, list[tuple[int, int]]]:
    """Spans of each base kind in code points; matches that fail their test are dropped without a retry."""
    out: dict[str, list[tuple[int, int]]] = {k: [] for k in KINDS}
    if "@" in text:
        out["email"] = _mails(text)
    if _DIGIT.search(text):
        out["ip"] = [m.span() for m in IP.finditer(text) if all(len(x) <= 3 and int(x or 0) <= 255 for x in (p.lstrip("0") for p in m[0].split(".")))] if "." in text else []
        for m in CARD.finditer(text):
            if m.end() - m.start() >= 13:
                digits = m[0].replace(" ", "").replace("-", "")
                if 13 <= len(digits) <= 19 and luhn(digits):
                    out["card"].append(m.span())
        if "+" in text:
            out["phone"] = [m.span() for m in PHONE.finditer(text) if 9 <= sum(c.isdigit() for c in m[0]) <= 15]
    return out


def terms_of(text: str) -> set[str]:
    """Different terms of a text, each lower-cased by itself as those near an entity are."""
    return set(_TERM.findall(text.lower())) if text.isascii() else {t.lower() for t in _TERM.findall(text)}


def neighbours(text: str, spans: dict[str, list[tuple[int, int]]], how: Disclosure) -> set[tuple[str, str]]:
    """(entity, term) for the terms within ``window`` terms of a protected entity, and (entity, '') for itself."""
    every = sorted((s, e, k) for k, found in spans.items() for s, e in found)
    if not every:
        return set()
    terms = [m for m in _TERM.finditer(text)]
    starts = [m.start() for m in terms]
    from bisect import bisect_left

    inside = set()
    for s, e, _ in every:
        for i in range(max(0, bisect_left(starts, s) - 1), len(terms)):
            if terms[i].start() >= e:
                break
            if terms[i].end() > s:
                inside.add(i)
    out = set()
    for s, e, kind in every:
        entity = f"{kind}:{re.sub('[^0-9]', '', text[s:e]) if kind in ('card', 'phone') else text[s:e].lower()}"
        out.add((entity, ""))
        low, high = bisect_left(starts, s), bisect_left(starts, e)
        for i in range(max(0, low - how.window), min(len(terms), high + how.window)):
            if i not in inside and len(terms[i][0]) >= how.least_letters:
                out.add((entity, terms[i][0].lower()))
    return out


def with_copies(docs: DataFrame, how: Disclosure) -> tuple[DataFrame, int]:
    """(text, copies), each text with the number of rows that hold exactly it, and the number of different texts.

    Only texts that occur more than once are looked up; the most frequent ones are broadcast.
    """
    marked = docs.select(F.coalesce("text", F.lit("")).alias("text")).withColumn("mark", F.xxhash64("text"))
    again = stage(docs.sparkSession, marked.groupBy("mark").agg(F.count(F.lit(1)).alias("copies")).filter("copies > 1"), "copies")
    total = docs.count() - again.agg(F.coalesce(F.sum(F.col("copies") - 1), F.lit(0)).alias("n")).first()["n"]
    joined = attach(marked, again, ["mark"], "copies", how.broadcast_terms)
    return joined.select("text", F.coalesce("copies", F.lit(1)).alias("copies")), total


def _counted(rows: DataFrame, keys_of, keys: list[str]) -> DataFrame:
    """Different texts of each key: every copy adds its share of one, combined in each task first."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total: dict[tuple, float] = {}

        def flushed() -> pa.RecordBatch:
            got = list(total)
            out = pa.RecordBatch.from_arrays([*(pa.array([g[i] for g in got], pa.string()) for i in range(len(keys))), pa.array(list(total.values()), pa.float64())], names=[*keys, "part"])
            total.clear()
            return out

        for batch in batches:
            for item, copies in zip(batch.column(0), batch.column(1)):
                share = 1.0 / copies.as_py()
                for key in keys_of(item.as_py() or ""):
                    total[key] = total.get(key, 0.0) + share
            if len(total) > 500_000:
                yield flushed()
        yield flushed()

    schema = ", ".join(f"{k} string" for k in keys) + ", part double"
    return rows.mapInArrow(run, schema).groupBy(*keys).agg(F.round(F.sum("part")).cast("long").alias("n"))


def entity_terms(texts: DataFrame, how: Disclosure) -> DataFrame:
    """(entity, term, n): different texts with the term near the entity; the empty term counts the entity itself."""
    return _counted(texts, lambda text: neighbours(text, base_spans(text), how), ["entity", "term"])


def term_texts(texts: DataFrame, wanted: DataFrame, how: Disclosure) -> DataFrame:
    """(term, n): different texts that hold each wanted term."""
    spark = texts.sparkSession
    known = [r["term"] for r in wanted.limit(how.broadcast_terms + 1).collect()]
    small = len(known) <= how.broadcast_terms
    held = spark.sparkContext.broadcast(frozenset(known) if small else None)

    def terms(text: str):
        found = terms_of(text)
        return [(t,) for t in (found if held.value is None else found & held.value)]

    counted = _counted(texts, terms, ["term"])
    return counted if small else counted.join(wanted, "term", "left_semi")


def disclosing_terms(docs: DataFrame, how: Disclosure = Disclosure()) -> DataFrame:
    """(term, share, removed): terms whose information about some protected entity exceeds a threshold."""
    spark = docs.sparkSession
    texts, total = with_copies(docs, how)
    pairs = stage(spark, entity_terms(texts, how).filter(F.col("n") >= how.support), "pairs")
    wanted = pairs.filter("term <> ''").select("term").distinct()
    held = term_texts(texts, wanted, how).withColumnRenamed("n", "n_term")
    entities = pairs.filter("term = ''").select("entity", F.col("n").alias("n_entity"))
    scored = pairs.filter("term <> ''").join(entities, "entity").join(held, "term")
    mutual = F.log(F.col("n") * F.lit(float(max(total, 1))) / (F.col("n_entity") * F.col("n_term")))
    own = F.log(F.lit(float(max(total, 1))) / F.col("n_entity"))
    share = F.when(own > 0, mutual / own).otherwise(0.0)
    out = scored.groupBy("term").agg(F.max(share).alias("share")).filter(F.col("share") >= how.generalise_from).withColumn("removed", F.col("share") >= how.remove_from)
    out = stage(spark, out, "terms")
    drop(spark, pairs)
    return out


def kind_of(term: str) -> str:
    """What a generalised term is replaced by."""
    return "<number>" if term.isdigit() else "<code>" if any(c.isdigit() for c in term) else "<name>" if term[:1].isupper() else "<word>"


def sanitised(text: str, spans: list[tuple[str, int, int]]) -> str:
    """The text with entities and removed terms masked and generalised terms replaced by their kind."""
    out, at = [], 0
    for start, end, kind in sorted((s, e, k) for k, s, e in spans):
        if start < at:
            at = max(at, end)
            continue
        out += [text[at:start], f"<{kind}>" if kind in KINDS else "" if kind == REMOVED else kind_of(text[start:end])]
        at = end
    return "".join([*out, text[at:]])


SCHEMA = "doc_id long, n_email long, n_ip long, n_card long, n_phone long, base string, spans string, sanitised string"


def _spans(text: str, flagged: dict[str, bool]) -> tuple[dict[str, list[tuple[int, int]]], list[tuple[str, int, int]]]:
    base = base_spans(text)
    every = [(k, s, e) for k in KINDS for s, e in base[k]]
    if flagged:
        if not flagged.keys().isdisjoint(terms_of(text)):
            added = []
            for m in _TERM.finditer(text):
                removed = flagged.get(m[0].lower())
                if removed is not None and not any(s < m.end() and m.start() < e for _, s, e in every):
                    added.append((REMOVED if removed else GENERAL, m.start(), m.end()))
            every = every + sorted(added, key=lambda x: (x[0] != REMOVED, x[1]))
    return base, every


def sanitise(docs: DataFrame, terms: DataFrame, how: Disclosure = Disclosure(), with_text: bool = True) -> DataFrame:
    """Counts, base and all spans, and the sanitised text, for every row of ``docs`` (doc_id, text).

    Disclosing terms are broadcast while they are at most ``broadcast_terms``. Beyond that
    each text gets its own terms by a join; rows with one text are dealt to groups of about
    ``group_rows``, and a term is repeated for ``salts`` tasks, so neither becomes hot.
    """
    spark = docs.sparkSession
    known = terms.select("term", "removed").limit(how.broadcast_terms + 1).collect()
    small = len(known) <= how.broadcast_terms
    held = spark.sparkContext.broadcast({r["term"]: r["removed"] for r in known} if small else None)
    rows = docs.select(F.col("doc_id").cast("long"), "text")
    if small:
        rows = rows.withColumn("own", F.lit(None).cast("array<string>"))
    else:
        groups = 1 + docs.count() // how.group_rows
        rows = rows.withColumns({"mark": F.xxhash64("text"), "part": F.pmod(F.xxhash64("doc_id", F.lit(3)), F.lit(groups)).cast("int")})

        def terms_in(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                for i in range(0, batch.num_rows, 256):
                    part = batch.slice(i, 256)
                    found = [sorted(terms_of(item.as_py() or "")) for item in part.column(2)]
                    yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(found, pa.list_(pa.string()))], names=["mark", "part", "found"])

        # the same terms as those counted: JVM patterns and lower-casing differ beyond ASCII
        words = rows.select("mark", "part", "text").mapInArrow(terms_in, "mark long, part int, found array<string>").select("mark", "part", F.explode("found").alias("term")).distinct()
        dealt = terms.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(how.salts - 1))))
        flagged = words.withColumn("salt", F.pmod(F.xxhash64("mark", "part"), F.lit(how.salts)).cast("int")).join(dealt, ["term", "salt"])
        per = flagged.groupBy("mark", "part").agg(F.collect_list(F.concat(F.when(F.col("removed"), "1").otherwise("0"), "term")).alias("own"))
        rows = rows.drop("own").join(per, ["mark", "part"], "left")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        common = held.value
        for batch in batches:
            for i in range(0, batch.num_rows, 256):
                part = batch.slice(i, 256)
                cols: list[list] = [[] for _ in range(7)]
                for item, own in zip(part.column(1), part.column(2)):
                    text = item.as_py() or ""
                    flagged = common if common is not None else {x[1:]: x[0] == "1" for x in own.as_py() or []}
                    base, every = _spans(text, flagged)
                    for c, k in zip(cols, KINDS):
                        c.append(len(base[k]))
                    cols[4].append(",".join(f"{k}:{s}:{e}" for k in KINDS for s, e in base[k]))
                    cols[5].append(",".join(f"{k}:{s}:{e}" for k, s, e in every))
                    cols[6].append(sanitised(text, every) if with_text else None)
                yield pa.RecordBatch.from_arrays([part.column(0), *(pa.array(c, pa.int64()) for c in cols[:4]), *(pa.array(c, pa.string()) for c in cols[4:])], names=["doc_id", *(f"n_{k}" for k in KINDS), "base", "spans", "sanitised"])

    return rows.select("doc_id", "text", "own").mapInArrow(run, SCHEMA)
