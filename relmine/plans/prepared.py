"""Inputs of the registered queries, prepared once for a call of a query and a folder: encoded, closed, extended."""

from __future__ import annotations

from dataclasses import dataclass
from functools import cached_property

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from relmine.functions import encode
from relmine.functions.params import SeqParams, above, absolute
from relmine.functions.session import cut, rows_of, small
from relmine.operators import baskets, seq_candidates, seq_counters, sequences, set_candidates, set_counters, taxonomy, tidlists
from relmine.sources import tables

SETS = {
    "part": (tables.part_baskets, tables.part_taxonomy),
    "trie": (tables.trie_baskets, tables.trie_taxonomy),
    "geo": (tables.supplier_baskets, tables.geo_taxonomy),
    "docs": (tables.word_baskets, tables.word_taxonomy),
}
SEQUENCES = {
    "type": lambda s, d: tables.order_sequences(s, d, "p_type"),
    "brand": lambda s, d: tables.order_sequences(s, d, "p_brand"),
    "noun": lambda s, d: tables.order_sequences(s, d, "noun"),
    "kinds": tables.kind_sequences,
    "events": tables.event_sequences,
    "dialogue": tables.dialogue_sequences,
}
_held: dict = {}


def names(df: DataFrame, book: DataFrame, k: int, column: str = "items") -> DataFrame:
    """item1 ... itemk beside the other columns, decoded (null where the pattern is shorter)."""
    out = df
    for j in range(k):
        own = small(book.select(F.col("code").alias("_c"), F.col("item").alias(f"item{j + 1}")), book)
        out = out.withColumn("_k", F.get(column, F.lit(j))).join(own, F.col("_k") == F.col("_c"), "left").drop("_k", "_c")
    return out.drop(column)


@dataclass
class SetInput:
    spark: SparkSession
    sf_dir: str
    name: str

    @cached_property
    def t_named(self) -> DataFrame:
        return SETS[self.name][0](self.spark, self.sf_dir)  # not written: with names it would take more disk than the tables

    @cached_property
    def tax_named(self) -> DataFrame:
        return cut(SETS[self.name][1](self.spark, self.sf_dir))

    @cached_property
    def book(self) -> DataFrame:
        items = self.t_named.select("item").union(self.tax_named.select("parent")).union(self.tax_named.select("child"))
        return cut(encode.fit(items))

    @cached_property
    def encoded(self) -> DataFrame:
        return encode.apply(self.t_named, self.book, "item")

    @cached_property
    def t(self) -> DataFrame:
        return cut(self.encoded)

    @cached_property
    def tax(self) -> DataFrame:
        return cut(encode.apply(self.tax_named, self.book, "parent", "child"))

    @cached_property
    def ancestors(self) -> DataFrame:
        return cut(taxonomy.close(self.tax))

    @cached_property
    def packed(self) -> DataFrame:
        return cut(baskets.extended(self.__dict__.get("t", self.encoded), self.ancestors))

    @cached_property
    def star(self) -> DataFrame:
        return baskets.apart(self.packed)

    @cached_property
    def n(self) -> int:
        return rows_of(self.packed) if "packed" in self.__dict__ else self.t.select("tid").distinct().count()

    @cached_property
    def lists(self) -> DataFrame:
        return cut(tidlists.build(self.t, self.ancestors, None, "union", groups=self.n))

    def level(self, share: str) -> SetLevel:
        self.packed  # noqa: B018 - all counters of a level but lists read it, and it tells n
        return _once(("level", self.sf_dir, self.name, share), self.spark, lambda: SetLevel(self, absolute(share, self.n)))


@dataclass
class SetLevel:
    """Tables of the first passes at one support."""

    of: SetInput
    minsup: int

    @cached_property
    def f1(self) -> DataFrame:
        return cut(above(baskets.singles(self.of.star), "support", self.minsup))

    @cached_property
    def packed(self) -> DataFrame:
        return cut(baskets.gathered(baskets.keep_frequent(self.of.star, self.f1)))

    @cached_property
    def rows(self) -> DataFrame:
        return baskets.apart(self.packed.repartition("tid"))  # dealt as baskets: joins on the tid shuffle no rows

    @cached_property
    def c2(self) -> DataFrame:
        return cut(set_candidates.pairs(self.f1, self.of.ancestors))

    @cached_property
    def f2(self) -> DataFrame:
        return cut(above(set_counters.pass2_direct(self.rows, self.f1, self.of.ancestors), "support", self.minsup))

    @cached_property
    def c3(self) -> DataFrame:
        return cut(set_candidates.grow(self.f2, 3))


@dataclass
class SeqInput:
    spark: SparkSession
    sf_dir: str
    name: str

    @cached_property
    def named(self) -> DataFrame:
        return cut(SEQUENCES[self.name](self.spark, self.sf_dir))

    @cached_property
    def book(self) -> DataFrame:
        return cut(encode.fit(self.named))

    @cached_property
    def d(self) -> DataFrame:
        return cut(encode.apply(self.named, self.book, "item").select("sid", "time", "item"))

    @cached_property
    def n(self) -> int:
        return self.d.select("sid").distinct().count()

    def level(self, share: str, window: int, min_gap: int, max_gap: int | None) -> SeqLevel:
        p = SeqParams(absolute(share, self.n), window, min_gap, max_gap)
        return _once(("seqlevel", self.sf_dir, self.name, p), self.spark, lambda: SeqLevel(self, p))


@dataclass
class SeqLevel:
    of: SeqInput
    p: SeqParams

    @cached_property
    def f1(self) -> DataFrame:
        return cut(above(sequences.singles(self.of.d), "support", self.p.minsup))

    @cached_property
    def rows(self) -> DataFrame:
        return cut(sequences.keep_frequent(self.of.d, self.f1))

    @cached_property
    def lists(self) -> DataFrame:
        return sequences.layout(self.rows)

    @cached_property
    def chunks(self) -> DataFrame:
        return sequences.chunks(self.rows, self.of.n)

    @cached_property
    def c2(self) -> DataFrame:
        return cut(seq_candidates.pairs(self.f1))

    @cached_property
    def f2(self) -> DataFrame:
        return cut(above(seq_counters.cascade(self.c2, self.rows, 2, self.p), "support", self.p.minsup))

    @cached_property
    def c3(self) -> DataFrame:
        return cut(seq_candidates.grow(self.f2, 3, self.p.max_gap))


def forget() -> None:
    """From here on inputs are read and prepared anew."""
    _held.clear()


def _once(key: tuple, spark: SparkSession, make):
    key = (spark.sparkContext.applicationId, *key)
    if key not in _held:
        for old in [k for k in _held if k[0] != key[0]]:
            del _held[old]
        _held[key] = make()
    return _held[key]


def sets(spark: SparkSession, sf_dir: str, name: str = "part") -> SetInput:
    return _once(("sets", sf_dir, name), spark, lambda: SetInput(spark, sf_dir, name))


def seqs(spark: SparkSession, sf_dir: str, name: str = "type") -> SeqInput:
    return _once(("seqs", sf_dir, name), spark, lambda: SeqInput(spark, sf_dir, name))
