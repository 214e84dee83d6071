"""Secret scans with DataFrame functions only: fixed patterns and character Markov models.

Fixed patterns give the base spans. Beside them, runs of key characters that no pattern
explains are scored by two first-order Markov models over characters, one of random
strings and one of ordinary identifiers; the mean log-likelihood ratio of a run's
transitions decides. Both models are counted from labelled strings:

* random: keys drawn from a hash in the usual alphabets, and what the base patterns
  found in a bounded sample of documents;
* ordinary: words of the same sample, compounds made of them, numbers, and ruled lines.

Every fourth labelled string, by its hash, is held out of the models. The threshold lies
half way between what nearly all held-out ordinary strings stay below and what nearly all
held-out random ones reach.

Positions come from ``split`` and ``regexp_extract_all``: pieces between matches and the
matches alternate, so running sums of their lengths are the spans, in code points.

Defined results: a null text is empty and has no span; equal texts get equal spans;
repeated rows stay; the columns of a row come back in one struct, so no name of theirs can
clash with a result; a run shorter than ``Markov.length`` is too short to be told.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Fixed patterns: kind, pattern, group whose length counts, least length.
ASSIGN = r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
BASE = (("assign", ASSIGN, 2, 6), ("access", r"AKIA[A-Z0-9]+", 0, 20), ("hex", r"[0-9a-f]+", 0, 24))
#: What each kind can't do without: a text that fails it holds no span of the kind.
NEEDS = {"assign": r"[:=]", "access": r"AKIA[A-Z0-9]{16}", "hex": r"[0-9a-f]{24}"}
KINDS = ("assign", "access", "hex", "markov")
SPAN = "struct<start:int,rank:int,kind:string,end:int>"
ALPHABET = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/_=-"
#: Characters of a run that may be a key.
RUN = "[A-Za-z0-9+/_=-]"


@dataclass(frozen=True)
class Markov:
    """``sample`` bounds the documents, and ``strings`` the words of them, that give labelled examples.

    ``length`` is the shortest run that is scored; ``quantile`` of the held-out strings lie
    on their own side before the threshold is put between both.
    """

    sample: int = 2000
    strings: int = 150_000
    drawn: int = 3000
    smooth: float = 0.5
    length: int = 16
    quantile: float = 0.9995


@dataclass(frozen=True)
class Model:
    """Log-likelihood ratio of each transition, row by row, and the least mean of a secret."""

    ratios: tuple[float, ...]
    least: float
    how: Markov


def located(text: Column, pattern: str, group: int, least: int, kind: str) -> Column:
    """Spans of all leftmost non-overlapping matches whose ``group`` has at least ``least`` characters."""
    pieces = F.split(text, pattern, -1)
    found = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    sized = F.regexp_extract_all(text, F.lit(pattern), F.lit(group)) if group else found
    steps = F.zip_with(F.slice(pieces, 1, F.size(found)), F.zip_with(found, sized, lambda a, b: F.struct(F.length(a).alias("n"), F.length(b).alias("g"))), lambda gap, m: F.struct(F.length(gap).alias("gap"), m["n"].alias("n"), m["g"].alias("g")))
    empty = F.lit(None).cast(f"array<{SPAN}>")
    begun = F.struct(F.lit(0).alias("at"), F.coalesce(empty, F.array().cast(f"array<{SPAN}>")).alias("out"))

    def step(acc: Column, m: Column) -> Column:
        start = acc["at"] + m["gap"]
        span = F.struct(start.alias("start"), F.lit(KINDS.index(kind)).alias("rank"), F.lit(kind).alias("kind"), (start + m["n"]).alias("end"))
        return F.struct((start + m["n"]).alias("at"), F.when(m["g"] >= least, F.concat(acc["out"], F.array(span))).otherwise(acc["out"]).alias("out"))

    return F.aggregate(steps, begun, step, lambda acc: acc["out"])


def no_spans() -> Column:
    return F.array().cast(f"array<{SPAN}>")


def base_spans(text: Column) -> dict[str, Column]:
    """Spans of each fixed kind."""
    return {kind: F.when(text.rlike(NEEDS[kind]) & text.rlike(pattern), located(text, pattern, group, least, kind)).otherwise(no_spans()) for kind, pattern, group, least in BASE}


def labelled_strings(docs: DataFrame, how: Markov = Markov()) -> DataFrame:
    """(string, random boolean): examples of both classes from at most ``sample`` documents and a hash."""
    spark = docs.sparkSession
    key = F.sha2(F.concat(F.lit("key"), F.col("id").cast("string")), 256)
    half = F.sha2(F.concat(F.lit("more"), F.col("id").cast("string")), 256)
    packed = F.base64(F.unhex(F.concat(key, half)))
    drawn = spark.range(how.drawn).select(F.explode(F.array(
        F.substring(packed, 1, 40), F.substring(F.regexp_replace(packed, "[+/=]", ""), 3, 32), F.substring(key, 1, 40), F.upper(F.substring(F.regexp_replace(packed, "[+/=]", ""), 9, 24)), F.translate(F.substring(packed, 5, 36), "+/", "-_"),
    )).alias("string"), F.lit(True).alias("random"))
    rows = docs.select(F.coalesce(F.count(F.lit(1)), F.lit(0)).alias("n")).first()["n"]
    share = min(1.0, how.sample / rows) if rows else 0.0
    some = docs.filter(F.pmod(F.xxhash64("doc_id"), F.lit(1 << 30)) < int(share * (1 << 30))).select(F.coalesce("text", F.lit("")).alias("text"))
    known = some.select(F.explode(F.concat(*(F.regexp_extract_all("text", F.lit(p), F.lit(g)) for _, p, g, _ in BASE[:2]))).alias("string")).filter("length(string) >= 20").select("string", F.lit(True).alias("random"))
    words = some.select(F.array_distinct(F.regexp_extract_all("text", F.lit(r"[A-Za-z]{4,}"), F.lit(0))).alias("w")).filter("size(w) > 0")
    n_words = words.agg(F.sum(F.size("w")).alias("n")).first()["n"] or 0
    pairs = words.select(F.explode(F.zip_with("w", F.slice("w", 2, F.size("w")), lambda a, b: F.struct(a.alias("a"), F.coalesce(b, a).alias("b")))).alias("x")).select("x.a", "x.b")
    pairs = pairs.filter(F.pmod(F.xxhash64("a", "b"), F.lit(1 << 30)) < int(min(1.0, how.strings / max(n_words, 1)) * (1 << 30)))
    ordinary = pairs.select(F.explode(F.array("a", F.upper("a"), F.concat_ws("_", "a", "b"), F.concat_ws("-", "a", "b"), F.concat(F.lower("a"), F.initcap("b")), F.concat_ws("/", "a", "b"))).alias("string"))
    number = F.conv(F.substring(F.md5(F.col("id").cast("string")), 1, 15), 16, 10)
    counted = spark.range(how.drawn // 3).select(F.explode(F.array(
        F.substring(F.concat(number, number), 1, 16), F.concat(F.lit("item_"), F.col("id").cast("string")), F.concat_ws("-", F.substring(number, 1, 4), F.substring(number, 5, 2), F.substring(number, 7, 2), F.substring(number, 9, 4)), F.concat_ws("/", F.substring(number, 2, 4), F.substring(number, 6, 6)),
    )).alias("string"))
    ruled = spark.range(12, 44).select(F.explode(F.array(*(F.expr(f"repeat('{c}', cast(id as int))") for c in "-=_+/"))).alias("string"))
    usual = ordinary.union(counted).union(ruled).select("string", F.lit(False).alias("random"))
    return drawn.union(known).union(usual)


def held_out() -> Column:
    """Every fourth string, by its hash."""
    return F.pmod(F.xxhash64("string", F.lit(11)), F.lit(4)) == 0


def transition_ratios(labelled: DataFrame, how: Markov = Markov()) -> tuple[float, ...]:
    """Log-likelihood ratio of each character transition, row by row; at most alphabet-squared counts are read."""
    pairs = labelled.filter("length(string) > 1").select("random", F.explode(F.transform(F.sequence(F.lit(1), F.length("string") - 1), lambda i: F.substring(F.col("string"), i, F.lit(2)))).alias("pair"))
    size = len(ALPHABET)
    n = {True: [[how.smooth] * size for _ in ALPHABET], False: [[how.smooth] * size for _ in ALPHABET]}
    for r in pairs.groupBy("random", "pair").count().collect():
        a, b = ALPHABET.find(r["pair"][0]), ALPHABET.find(r["pair"][1])
        if a >= 0 and b >= 0:
            n[r["random"]][a][b] += r["count"]
    out = []
    for a in range(size):
        sums = {k: sum(n[k][a]) for k in n}
        out += [math.log(n[True][a][b] / sums[True]) - math.log(n[False][a][b] / sums[False]) for b in range(size)]
    return tuple(out)


def train(docs: DataFrame, how: Markov = Markov()) -> Model:
    """Both models from labelled strings, and the threshold from those held out."""
    labelled = labelled_strings(docs, how)
    ratios = transition_ratios(labelled.filter(~held_out()), how)
    mean = ratio(F.col("string"), ratios) / (F.length("string") - 1)
    scored = labelled.filter(held_out() & (F.length("string") >= how.length)).select("random", mean.alias("mean"))
    ends = {r["random"]: r["at"] for r in scored.groupBy("random").agg(F.when(F.col("random"), F.percentile_approx("mean", 1 - how.quantile, 100_000)).otherwise(F.percentile_approx("mean", how.quantile, 100_000)).alias("at")).collect()}
    return Model(ratios, (ends.get(True, 1.0) + ends.get(False, 0.0)) / 2, how)


def ratio(string: Column, ratios: tuple[float, ...]) -> Column:
    """Sum of the log-likelihood ratios of all transitions of a string over the alphabet."""
    size = len(ALPHABET)
    table = F.split(F.lit(",".join(f"{x:.5f}" for x in ratios)), ",").cast("array<double>")
    codes = F.split(F.lit(",".join(str(ALPHABET.find(chr(c))) for c in range(128))), ",").cast("array<int>")
    ids = F.transform(F.split(string, ""), lambda c: F.element_at(codes, F.ascii(c) + 1))
    moves = F.zip_with(F.slice(ids, 1, F.length(string) - 1), F.slice(ids, 2, F.length(string)), lambda a, b: F.coalesce(F.element_at(table, a * size + b + 1), F.lit(0.0)))
    return F.aggregate(moves, F.lit(0.0), lambda s, x: s + x)


def markov_spans(text: Column, model: Model) -> Column:
    """Runs of key characters which the model of random strings explains better; only texts that hold one are cut up."""
    pattern = f"{RUN}{{{model.how.length},}}"
    holds = text.rlike(pattern) & F.exists(F.regexp_extract_all(text, F.lit(pattern), F.lit(0)), lambda r: is_random(r, model))
    runs = F.when(holds, located(text, pattern, 0, model.how.length, "markov")).otherwise(no_spans())
    return F.filter(runs, lambda s: is_random(F.substring(text, s["start"] + 1, s["end"] - s["start"]), model))


def is_random(string: Column, model: Model) -> Column:
    """Whether a run of at least ``Markov.length`` key characters is a random string."""
    return ratio(string, model.ratios) >= model.least * (F.length(string) - 1)


def joined(spans: Column) -> Column:
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")


def find_secrets(docs: DataFrame, model: Model) -> DataFrame:
    """(row, base, spans, n_<kind>): every row of ``docs`` as a struct of its columns, with base spans, all spans and counts."""
    text = F.coalesce(F.col("text"), F.lit(""))
    found = docs.select(F.struct(*(docs[c] for c in docs.columns)).alias("row"), *(v.alias(k) for k, v in base_spans(text).items()), markov_spans(text, model).alias("markov"))
    sorted_ = found.select("row", "assign", "access", "hex", "markov", F.array_sort(F.concat("assign", "access", "hex")).alias("base"))
    added = F.filter("markov", lambda s: ~F.exists("base", lambda b: (b["start"] < s["end"]) & (s["start"] < b["end"])))
    return sorted_.select("row", "base", F.array_sort(F.concat("base", added)).alias("spans"), *(F.size(k).cast("long").alias(f"n_{k}") for k, *_ in BASE))


def redacted(text: Column, spans: Column, mask: str = "<secret>") -> Column:
    """The text with every maximal stretch covered by spans replaced by ``mask``; null stays null."""
    begun = F.struct(F.lit(0).alias("at"), F.lit("").alias("out"))

    def step(acc: Column, s: Column) -> Column:
        fresh = F.concat(acc["out"], F.substring(text, acc["at"] + 1, s["start"] - acc["at"]), F.lit(mask))
        return F.struct(F.greatest(acc["at"], s["end"]).alias("at"), F.when(s["start"] >= acc["at"], fresh).otherwise(acc["out"]).alias("out"))

    whole = F.aggregate(spans, begun, step, lambda acc: F.concat(acc["out"], F.substring(text, acc["at"] + 1, F.length(text))))
    return F.when(F.size(spans) > 0, whole).otherwise(text)
