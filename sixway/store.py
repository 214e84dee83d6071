"""A triple store over staged tables: every part is built at its first use and kept for the session."""

from __future__ import annotations

import re
import threading
import warnings
from bisect import bisect_right
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass
from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .operators import ids as ids_
from .operators import indexes, labels, ranges, stats, translate
from .sources import mapping
from .staging import fresh, materialise

_OPEN: dict[tuple, "TripleStore"] = {}


@dataclass(frozen=True)
class Sizing:
    """How the parts of a store follow from what is counted.

    A region holds about ``region_rows`` rows: enough work to outweigh a task's start ten times
    over. ``keys`` sampled keys stand for each region; the least numbers hold for small data.
    """

    region_rows: int = 10_000_000
    keys: int = 500
    least_regions: int = 4
    most_regions: int = 100_000
    least_reducers: int = 8
    labels_per_reducer: int = 5_000_000

    def regions(self, rows: int) -> int:
        return max(self.least_regions, min(self.most_regions, -(-rows // self.region_rows)))

    def reducers(self, labels: int) -> int:
        return max(self.least_reducers, ids_.reducers_for(labels, self.labels_per_reducer))


@dataclass
class Region:
    """A region of an order on the driver: its number, least and greatest key, rows."""

    region_id: int
    lo: tuple[int, int, int]
    hi: tuple[int, int, int]
    rows: int


class TripleStore:
    """Dictionaries, six orders, statistics and manifests of one dataset.

    The raw data is read twice: to count labels, and to encode the triples. Everything else
    comes from what these two passes wrote.
    """

    def __init__(self, spark: SparkSession, sf_dir: str, dataset: str, sizing: Sizing = Sizing()):
        self.spark, self.sf_dir, self.dataset, self.sizing = spark, sf_dir, dataset, sizing
        self.passes = 0  # times that the raw data was asked for
        self._kept: dict[str, object] = {}
        self._guard, self._locks = threading.Lock(), {}

    def _once(self, name: str, make):
        """A part, built at its first use; users at the same time wait for the one that builds it."""
        if name not in self._kept:
            with self._guard:
                lock = self._locks.setdefault(name, threading.RLock())
            with lock:
                if name not in self._kept:
                    self._kept[name] = make()
        return self._kept[name]

    def raw(self) -> DataFrame:
        """Triples with repetitions, read from the tables each time."""
        self.passes += 1
        return mapping.triples(self.spark, self.sf_dir, self.dataset)

    def raw_wide(self) -> DataFrame:
        """The same triples with one row for each row of a table, read from the tables each time."""
        self.passes += 1
        return mapping.wide_triples(self.spark, self.sf_dir, self.dataset)

    # counts, ids and dictionaries
    def block_counts(self) -> DataFrame:
        return self._once("block_counts", lambda: materialise(labels.block_label_counts(self.raw()), "counts"))

    def label_counts(self) -> DataFrame:
        return self._once("label_counts", lambda: materialise(labels.label_counts(self.block_counts()), "labels"))

    def raw_rows(self) -> int:
        """Triples with repetitions; each has three labels."""
        return self._once("raw_rows", lambda: (self.block_counts().agg(F.sum("n").alias("n")).first()["n"] or 0) // 3)

    def n_labels(self) -> int:
        return self._once("n_labels", lambda: self.label_counts().count())

    @property
    def reducers(self) -> int:
        return self.sizing.reducers(self.n_labels())

    @property
    def regions(self) -> int:
        return self.sizing.regions(self.raw_rows())

    def ids(self) -> DataFrame:
        """(label, id, n), as assigned."""

        def make() -> DataFrame:
            empty = ids_.empty_reducers(self.label_counts(), self.reducers)
            if empty:
                warnings.warn(f"{empty} of {self.reducers} reducers have no label: ids don't follow frequency; use fewer reducers", stacklevel=2)
            return materialise(ids_.loose_ids(self.label_counts(), self.reducers), "ids")

        return self._once("ids", make)

    def label_cuts(self) -> list[ranges.Cut]:
        """Cuts of the label space: every sampled triple gives its three labels, so frequent ones weigh more."""

        def make() -> list[ranges.Cut]:
            some = self.sample().select(F.explode(F.array("s", "p", "o")).alias("id")).join(self.ids().select("id", "label"), "id")
            return ranges.split_points(some.select("label"), ["label"], self.sizing.regions(self.n_labels()))

        return self._once("label_cuts", make)

    def id_width(self) -> int:
        """Ids in each range of the id dictionary: equal widths, as ids are dense."""
        return max(1, -(-self.n_labels() // self.sizing.regions(self.n_labels())))

    def by_label(self) -> DataFrame:
        """(label, id, n, region_id): the dictionary in order of labels."""
        return self._once("by_label", lambda: indexes.write_sorted(self.ids(), ["label"], self.label_cuts(), fresh(self.spark, "by-label")))

    def by_id(self) -> DataFrame:
        """(id, label, region_id): the dictionary in order of ids."""

        def make() -> DataFrame:
            width = self.id_width()
            cuts = [(c,) for c in range(width, self.n_labels(), width)]
            return indexes.write_sorted(self.ids().select("id", "label"), ["id"], cuts, fresh(self.spark, "by-id"))

        return self._once("by_id", make)

    # encoding, orders and statistics
    def translation(self) -> DataFrame:
        return self._once("translation", lambda: materialise(translate.block_translation(translate.label_postings(self.ids(), labels.block_labels(self.block_counts()))), "translation"))

    def encoded(self) -> DataFrame:
        """Distinct triples as ids."""
        return self._once("encoded", lambda: materialise(translate.encode_triples(self.raw_wide(), self.translation(), translate.crowded_blocks(self.block_counts()), mapping.shapes(self.dataset)), "encoded"))

    def sample(self) -> DataFrame:
        """Encoded triples of a sample of about ``Sizing.keys`` rows for each region."""
        buckets = labels.buckets_for(self.raw_rows(), self.regions * self.sizing.keys)
        return self._once("sample", lambda: materialise(self.encoded().filter(labels.sampled(F.concat_ws("|", "s", "p", "o"), buckets)), "sample"))

    def cuts(self, perm: str) -> list[ranges.Cut]:
        """Cut keys of an order; one shared sample serves all six."""
        return self._once("cuts " + perm, lambda: ranges.split_points(indexes.permute(self.sample(), perm), indexes.KEY, self.regions))

    def _table(self, perm: str) -> tuple[str, list[int]]:
        """Name of an order's table and the marks of its regions."""

        def make() -> tuple[str, list[int]]:
            path = fresh(self.spark, f"index-{perm}")
            table = f"sixway_{path.rsplit('-', 1)[1]}_{perm}"
            return table, indexes.write_region_table(self.encoded(), perm, self.cuts(perm), table, path, self.n_labels().bit_length())

        return self._once("table " + perm, make)

    def orders(self, perms: tuple[str, ...] = stats.PERMS, at_once: int = 3) -> "TripleStore":
        """Write orders, ``at_once`` of them side by side, as one alone has too few regions to keep every core busy."""
        self.sample()
        self.n_labels()
        with ThreadPoolExecutor(at_once) as pool:
            list(pool.map(self._table, perms))
        return self

    def index(self, perm: str) -> DataFrame:
        """(k1, k2, k3, region_id, z): one bucket for each region, sorted inside."""
        return self.spark.table(self._table(perm)[0])

    def marks(self, perm: str) -> list[int]:
        return self._table(perm)[1]

    def manifest(self, perm: str) -> DataFrame:
        return self._once("manifest " + perm, lambda: materialise(ranges.manifest(self.index(perm), perm), "manifest"))

    def region_list(self, perm: str) -> list[Region]:
        """The manifest on the driver, ascending; one entry for each region."""

        def make() -> list[Region]:
            rows = sorted(self.manifest(perm).collect(), key=lambda r: r["region_id"])
            return [Region(r["region_id"], (r["lo_k1"], r["lo_k2"], r["lo_k3"]), (r["hi_k1"], r["hi_k2"], r["hi_k3"]), r["rows"]) for r in rows]

        return self._once("regions " + perm, make)

    def spanned(self, perm: str, prefix: tuple[int, ...]) -> list[Region]:
        """Regions that may hold keys with this prefix."""
        d = len(prefix)
        return [r for r in self.region_list(perm) if r.lo[:d] <= prefix <= r.hi[:d]]

    def _prefix_cuts(self, perm: str, d: int) -> list[ranges.Cut]:
        return sorted({c[:d] for c in self.cuts(perm)})

    def pairs(self, perm: str) -> DataFrame:
        """(k1, k2, n, region_id): triples for the first two elements of an order, in that order."""

        def make() -> DataFrame:
            mirror = perm[1] + perm[0] + perm[2]
            if "pairs " + mirror in self._kept:  # the same groups
                rows = self._kept["pairs " + mirror].selectExpr("k2 AS k1", "k1 AS k2", "n")
            elif self.has("table " + perm):
                rows = stats.merge_edge_stats(stats.pair_stats_in_regions(self.index(perm)))
            else:  # no order is written only to be counted
                rows = stats.pair_stats(self.encoded(), perm)
            return indexes.write_sorted(rows, ["k1", "k2"], self._prefix_cuts(perm, 2), fresh(self.spark, "pairs"))

        return self._once("pairs " + perm, make)

    def singles(self, perm: str) -> DataFrame:
        """(k1, n_k2, avg_k3, region_id): distinct seconds and mean thirds of each first element, in order."""
        return self._once("singles " + perm, lambda: indexes.write_sorted(stats.single_stats(self.pairs(perm).drop("region_id")), ["k1"], self._prefix_cuts(perm, 1), fresh(self.spark, "singles")))

    def has(self, part: str) -> bool:
        """Whether a part has been built already."""
        return part in self._kept

    def holding(self, ids: dict[str, int]) -> DataFrame:
        """Triples (s, p, o) with these elements: a range of an order that has been built and begins with them, else a scan."""
        for perm in stats.PERMS:
            if ids and frozenset(perm[: len(ids)]) == frozenset(ids) and self.has("table " + perm):
                rows = self.index(perm)
                if self.has("regions " + perm):
                    rows = rows.filter(F.col("z").isin([self.marks(perm)[r.region_id] for r in self.spanned(perm, tuple(ids[c] for c in perm[: len(ids)]))]))
                for c, key in zip(perm[: len(ids)], indexes.KEY):
                    rows = rows.filter(F.col(key) == ids[c])
                return rows.select(*(F.col(key).alias(c) for c, key in zip(perm, indexes.KEY)))
        rows = self.encoded()
        for c, i in ids.items():
            rows = rows.filter(F.col(c) == i)
        return rows

    def distinct_of(self, c: str) -> int:
        """Distinct values of one position: rows of a statistics table if one has been built, else counted."""
        built = [p for p in stats.PERMS if p[0] == c and self.has("singles " + p)]
        return self._once("distinct " + c, lambda: self.singles(built[0]).count() if built else self.encoded().select(c).distinct().count())

    def count_of(self, perm: str, k1: int, k2: int) -> int:
        """Triples with these first two elements: a lookup in one file, or a count of their range while there are no statistics."""
        if not self.has("pairs " + perm):
            return self._once(f"count {perm[:2]} {k1} {k2}", lambda: self.holding({perm[0]: k1, perm[1]: k2}).count())
        region = bisect_right(self._prefix_cuts(perm, 2), (k1, k2))
        got = self.pairs(perm).filter(f"region_id = {region} and k1 = {k1} and k2 = {k2}").select("n").first()
        return got["n"] if got else 0

    def single_of(self, perm: str, k1: int) -> tuple[int, float]:
        """Distinct seconds of a first element and their mean number of thirds: a lookup in one file.

        While there are no statistics, the element's range is grouped: to build them for all
        elements costs far more than what a single query needs.
        """
        if not self.has("singles " + perm):

            def make() -> tuple[int, float]:
                sizes = self.holding({perm[0]: k1}).groupBy(perm[1]).agg(F.count(F.lit(1)).alias("n"))
                got = sizes.agg(F.count(F.lit(1)).alias("n_k2"), F.sum("n").alias("n")).first()
                return (got["n_k2"], got["n"] / got["n_k2"]) if got["n_k2"] else (0, 0.0)

            return self._once(f"single {perm[:2]} {k1}", make)
        region = bisect_right(self._prefix_cuts(perm, 1), (k1,))
        got = self.singles(perm).filter(f"region_id = {region} and k1 = {k1}").select("n_k2", "avg_k3").first()
        return (got["n_k2"], got["avg_k3"]) if got else (0, 0.0)

    def load(self, at_once: int = 6) -> "TripleStore":
        """The full bulk load: two dictionaries, six orders, twelve statistics.

        ``at_once`` parts are written side by side; with one at a time the shuffle needs a sixth of the space.
        """
        self.encoded()
        self.sample()

        def statistics(perm: str) -> None:
            self.pairs(perm)
            self.singles(perm)

        with ThreadPoolExecutor(at_once) as pool:
            others = [pool.submit(self.by_label), pool.submit(self.by_id)]
            list(pool.map(self._table, stats.PERMS))
            list(pool.map(statistics, ("spo", "pos", "sop")))  # the mirrored three are the same rows in another order
            list(pool.map(statistics, ("pso", "ops", "osp")))
            for f in others:
                f.result()
        return self

    def bucketed(self, by: str) -> str:
        """Name of the merge layout's table: by predicate, bucketed and sorted on subject or object."""

        def make() -> str:
            path = fresh(self.spark, f"merge-{by}")
            table = "sixway_" + path.rsplit("-", 1)[1] + "_" + by
            indexes.write_bucketed(self.encoded(), table, by, self.regions, path)
            return table

        return self._once("bucketed " + by, make)

    def lookup_labels(self, terms: list[str]) -> DataFrame:
        """(label, id) of the terms that exist; only the ranges that can hold them are read."""
        cuts = self.label_cuts()
        regions = sorted({bisect_right(cuts, (t,)) for t in terms})
        rows = self.by_label()
        return rows.filter(rows["region_id"].isin(regions) & rows["label"].isin(terms)).select("label", "id")

    def lookup_ids(self, ids: list[int]) -> DataFrame:
        """(id, label) of the ids that exist; only the ranges that can hold them are read."""
        width = self.id_width()
        rows = self.by_id()
        return rows.filter(rows["region_id"].isin(sorted({i // width for i in ids})) & rows["id"].isin(ids)).select("id", "label")

    def find_labels(self, terms: list[str]) -> DataFrame:
        """(label, id) of the terms that exist; one scan of the dictionary while its sorted form hasn't been written."""
        return self.lookup_labels(terms) if self.has("by_label") else self.ids().filter(F.col("label").isin(terms)).select("label", "id")

    def id_of(self, *terms: str) -> dict[str, int]:
        """Ids of a query's constants; unknown ones are left out. One lookup for all."""
        known = self._once("terms", dict)
        rest = [t for t in terms if t not in known]
        if rest:
            found = {r["label"]: r["id"] for r in self.find_labels(rest).collect()}
            known.update({t: found.get(t) for t in rest})
        return {t: known[t] for t in terms if known[t] is not None}

    def _views(self) -> dict:
        """Names of the views over the store with what makes them."""
        out = {"dictionary": self.ids, "triples": self.encoded}
        for perm in stats.PERMS:
            a, b, c = perm
            out |= {perm: partial(self.index, perm), f"{a}{b}_{c}": partial(self.pairs, perm), f"{a}_{b}{c}": partial(self.singles, perm)}
        return out

    def register_views(self, prefix: str = "") -> None:
        """Temp views over the store: dictionary, six orders, twelve statistics."""
        for name, make in self._views().items():
            make().createOrReplaceTempView(prefix + name)

    def sql(self, text: str, prefix: str = "u_") -> DataFrame:
        """Plain SQL over the views; only the parts whose views the text names are built."""
        words = set(re.findall(r"\w+", text))
        for name, make in self._views().items():
            if prefix + name in words:
                make().createOrReplaceTempView(prefix + name)
        return self.spark.sql(text)


class EncodedStore(TripleStore):
    """A store over triples that are encoded already, with another store's dictionary."""

    def __init__(self, parent: TripleStore, encoded: DataFrame, sizing: Sizing = Sizing()):
        super().__init__(parent.spark, parent.sf_dir, parent.dataset, sizing)
        self.parent = parent
        self._kept["encoded"] = encoded

    def raw(self) -> DataFrame:
        raise ValueError("only encoded triples are held")

    def raw_rows(self) -> int:
        return self._once("raw_rows", lambda: self.encoded().count())

    def ids(self) -> DataFrame:
        return self.parent.ids()

    def by_label(self) -> DataFrame:
        return self.parent.by_label()

    def label_cuts(self) -> list[ranges.Cut]:
        return self.parent.label_cuts()

    def by_id(self) -> DataFrame:
        return self.parent.by_id()

    def n_labels(self) -> int:
        return self.parent.n_labels()


def open_store(spark: SparkSession, sf_dir: str, dataset: str = "u", **options) -> TripleStore:
    """The session's store of a dataset."""
    key = (spark.sparkContext.applicationId, sf_dir, dataset, tuple(sorted(options.items())))
    if key not in _OPEN:
        _OPEN[key] = TripleStore(spark, sf_dir, dataset, **options)
    return _OPEN[key]
