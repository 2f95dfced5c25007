"""Support of candidate itemsets, counted in interchangeable ways.

Each counter takes candidates (``items``, an ascending array of k items), the extended transactions
(tid, item), distinct, and k, and gives (items, support) for candidates that occur at all.  Results are
equal; costs are not.

Joins are on the tid alone, and what candidates ask of items is looked up after them: occurrences stay with
their transaction, and only the transactions' own rows are shuffled.
"""

from __future__ import annotations

from collections import Counter
from itertools import combinations

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

from relmine.functions import encode
from relmine.functions.session import BROADCAST_BYTES, cut, rows_of, small
from relmine.operators import baskets

#: Keys that an emitting function holds before it hands its partial counts on.
FLUSH = 500_000


def _item(j: int):
    return F.col("items")[j]


def chain(cands: DataFrame, t: DataFrame, k: int) -> DataFrame:
    """k joins with the transactions, all on one tid; rows that begin no candidate go at once."""
    wide = cands.select(*[_item(j).alias(f"i{j}") for j in range(k)])
    met = lambda rows, *own: rows.join(small(wide.select(*own).distinct(), cands), list(own), "left_semi")
    places = [f"i{j}" for j in range(k)]
    own = [met(t.select("tid", F.col("item").alias(i)), i) for i in places]
    found = own[0]
    for j in range(1, k):
        found = met(found.join(own[j], "tid").where(F.col(places[j - 1]) < F.col(places[j])), *places[: j + 1])
    return found.groupBy(*places).agg(F.count("*").alias("support")).select(F.array(*places).alias("items"), "support")


def prefix_numbers(cands: DataFrame, k: int) -> DataFrame:
    """cands with p1 ... pk: the number of each of a candidate's prefixes, the least row number among the candidates that share it."""
    numbered = cands.select("items", F.monotonically_increasing_id().alias("row"))
    prefix = lambda level: Window.partitionBy(F.slice("items", 1, level))
    return cut(numbered.select("items", *[F.min("row").over(prefix(level)).alias(f"p{level}") for level in range(1, k)], F.col("row").alias(f"p{k}")))


def cascade(cands: DataFrame, t: DataFrame, k: int) -> DataFrame:
    """One join a level: the tids of a prefix are found once for all candidates that share it.  A row is a
    prefix's number, its last item and a tid, three integers at any level."""
    trie = prefix_numbers(cands, k)
    state = t.join(small(trie.select(_item(0).alias("item"), F.col("p1").alias("p")).distinct(), trie), "item").select("p", F.col("item").alias("last"), "tid")
    for level in range(2, k + 1):
        step = trie.select(F.col(f"p{level - 1}").alias("p"), _item(level - 1).alias("item"), F.col(f"p{level}").alias("q")).distinct()
        own = t.join(small(step.select("item").distinct(), trie), "item", "left_semi")
        state = state.join(own, "tid").where("last < item").join(small(step, trie), ["p", "item"]).select(F.col("q").alias("p"), F.col("item").alias("last"), "tid")
    counted = state.groupBy("p").agg(F.count("*").alias("support"))
    return counted.join(small(trie.select("items", F.col(f"p{k}").alias("p")), trie), "p").select("items", "support")


def _emit(packed: DataFrame, k: int) -> DataFrame:
    """All ascending k-combinations of each basket, by explodes inside generated code."""
    rows = packed.where(F.size("basket") >= k).select(F.posexplode("basket").alias("p", "i0"), "basket")
    for j in range(1, k):
        kept = [f"i{x}" for x in range(j)]
        rest = F.slice("basket", F.col("p") + 2, F.size("basket"))
        rows = rows.select(*kept, rest.alias("basket")).select(*kept, F.posexplode("basket").alias("p", f"i{j}"), "basket")
    return rows.select(F.array(*[F.col(f"i{j}") for j in range(k)]).alias("items"))


def combos(cands: DataFrame, t: DataFrame, k: int) -> DataFrame:
    """Emit every k-combination of every basket, keep candidates, count."""
    return _emit(baskets.gathered(t), k).join(small(cands.select("items"), cands), "items", "left_semi").groupBy("items").agg(F.count("*").alias("support"))


def combos_horizontal(cands: DataFrame, packed: DataFrame, k: int) -> DataFrame:
    """As combos, over baskets (tid, basket) gathered once for all passes."""
    return _emit(packed, k).join(small(cands.select("items"), cands), "items", "left_semi").groupBy("items").agg(F.count("*").alias("support"))


@udtf(returnType="items: array<int>")
class BasketTuples:
    """Table function over one transaction's rows, in item order: its k-combinations."""

    def __init__(self):
        self.basket, self.k = [], 0

    def eval(self, row, k: int):
        self.basket.append(row["item"])
        self.k = k

    def terminate(self):
        for c in combinations(self.basket, self.k):
            yield (list(c),)


def combos_udtf(cands: DataFrame, t: DataFrame, k: int) -> DataFrame:
    """As combos, with a table function that is fed partition by partition."""
    spark = t.sparkSession
    spark.udtf.register("basket_tuples", BasketTuples)
    t.createOrReplaceTempView("relmine_rows")
    made = spark.sql(f"select items from basket_tuples(table(relmine_rows) partition by (tid) order by (item), {int(k)})")
    return made.join(small(cands.select("items"), cands), "items", "left_semi").groupBy("items").agg(F.count("*").alias("support"))


def _counted(packed: DataFrame, walk) -> DataFrame:
    """Sum of the counters that ``walk(basket, counter)`` fills in each task."""

    def run(batches):
        def out():
            keys = list(held)
            yield pa.RecordBatch.from_arrays([pa.array([list(x) for x in keys], pa.list_(pa.int32())), pa.array([held[x] for x in keys], pa.int64())], ["items", "n"])
            held.clear()

        held: Counter = Counter()
        for b in batches:
            for basket in b["basket"].to_pylist():
                walk(basket, held)
                if len(held) > FLUSH:
                    yield from out()
        yield from out()

    return packed.select("basket").mapInArrow(run, "items array<int>, n long").groupBy("items").agg(F.sum("n").alias("support"))


def combos_partial(cands: DataFrame, t: DataFrame, k: int) -> DataFrame:
    """The emitting function counts for itself and hands partial counts on."""
    found = _counted(baskets.gathered(t), lambda basket, held: held.update(combinations(basket, k)))
    return found.join(small(cands.select("items"), cands), "items", "left_semi")


def _trie(rows: list) -> dict:
    root: dict = {}
    for items in rows:
        node = root
        for x in items:
            node = node.setdefault(x, {})
    return root


def _walk(node: dict, basket: list, at: int, left: int, path: tuple, held: Counter) -> None:
    for i in range(at, len(basket) - left + 1):
        below = node.get(basket[i])
        if below is not None:
            if left == 1:
                held[(*path, basket[i])] += 1
            else:
                _walk(below, basket, i + 1, left - 1, (*path, basket[i]), held)


#: Candidates that may be handed to a function whole.
MOST_IN_FUNCTION = 1_000_000


def combos_pruned(cands: DataFrame, t: DataFrame, k: int) -> DataFrame:
    """The emitting function has the candidates as a trie, and only candidates leave it; more than
    MOST_IN_FUNCTION of them are counted by combos."""
    return in_process(cands, baskets.gathered(t), k) or combos(cands, t, k)


def in_process(cands: DataFrame, packed: DataFrame, k: int) -> DataFrame | None:
    """The program baseline: every task walks its baskets through the candidate trie."""
    rows = cands.select("items").limit(MOST_IN_FUNCTION + 1).collect()
    if len(rows) > MOST_IN_FUNCTION:
        return None
    shared = packed.sparkSession.sparkContext.broadcast(_trie([r["items"] for r in rows]))
    return _counted(packed, lambda basket, held: _walk(shared.value, basket, 0, k, (), held))


def _paired(rows: DataFrame, giant: int, parts: int = 64) -> DataFrame:
    """(x, y) with x < y of every transaction.  Transactions of more than ``giant`` items are paired by parts: their
    left rows are dealt by a hash of the item, their right rows go to every part, so none is one task's work."""
    key = lambda name: F.col("item").alias(name)
    over = cut(rows.groupBy("tid").agg(F.count("*").alias("n")).where(F.col("n") > giant).select("tid"))
    if not rows_of(over):
        return rows.select("tid", key("x")).join(rows.select("tid", key("y")), "tid").where("x < y").select("x", "y")
    plain, large = rows.join(small(over), "tid", "left_anti"), rows.join(small(over), "tid", "left_semi")
    left = large.select("tid", F.pmod(F.xxhash64("item"), F.lit(parts)).cast("int").alias("part"), key("x"))
    right = large.select("tid", F.explode(F.sequence(F.lit(0), F.lit(parts - 1))).alias("part"), key("y"))
    few = plain.select("tid", key("x")).join(plain.select("tid", key("y")), "tid")
    return few.where("x < y").select("x", "y").union(left.join(right, ["tid", "part"]).where("x < y").select("x", "y"))


def without_kin(counts: DataFrame, ancestors: DataFrame | None) -> DataFrame:
    """(items, support) of pairs without those of an item and its ancestor."""
    if ancestors is None:
        return counts
    kin = ancestors.select(F.array(F.least("ancestor", "descendant"), F.greatest("ancestor", "descendant")).alias("items"))
    return counts.join(small(kin, ancestors), "items", "left_anti")


def pass2_direct(t: DataFrame, f1: DataFrame, ancestors: DataFrame | None = None, mode: str = "join", giant: int = 1 << 12) -> DataFrame:
    """Pairs without a candidate table: frequent rows only, x < y inside a transaction, no ancestor pairs."""
    rows = baskets.keep_frequent(t, f1)
    if mode == "join":
        both = _paired(rows, giant)
    else:
        both = _emit(baskets.gathered(rows), 2).select(_item(0).alias("x"), _item(1).alias("y"))
    counts = both.groupBy("x", "y").agg(F.count("*").alias("support")).select(F.array("x", "y").alias("items"), "support")
    return without_kin(counts, ancestors)


def two_groupings(cands: DataFrame, t: DataFrame, k: int) -> DataFrame:
    """Single items matched, grouped by candidate and tid, those complete counted.

    Candidates are numbered and taken by words of 64: a matched item is a word's number and, for each of the k places,
    the bits of the candidates that have the item there.  A transaction's words are united by place; what
    all places have in common are the complete ones."""
    numbered = cut(encode.fit(cands, "items").select((F.col("code") - 1).alias("number"), F.col("item").alias("items")))
    places = [f"m{j}" for j in range(k)]
    single = numbered.select(F.expr("cast(number div 64 as int) as word"), F.expr("shiftleft(1L, number % 64) as bit"), F.posexplode("items").alias("place", "item"))
    masks = single.groupBy("item", "word").agg(*[F.bit_or(F.when(F.col("place") == j, F.col("bit")).otherwise(F.lit(0).cast("long"))).alias(m) for j, m in enumerate(places)])
    united = t.join(small(masks, numbered, BROADCAST_BYTES // k), "item").groupBy("tid", "word").agg(*[F.bit_or(m).alias(m) for m in places])
    whole = united.select("word", F.expr(" & ".join(places)).alias("whole")).where("whole <> 0")
    counted = whole.groupBy("word").agg(F.array(*[F.sum(F.expr(f"shiftrightunsigned(whole, {b}) & 1")) for b in range(64)]).alias("counts"))
    each = counted.select("word", F.posexplode("counts").alias("place", "support")).where("support > 0").select((F.col("word") * 64 + F.col("place")).alias("number"), "support")
    return each.join(small(numbered), "number").select("items", "support")


def three_way(cands: DataFrame, t: DataFrame, k: int) -> DataFrame:
    """Candidates with the occurrences of both parents; the occurrences of parents are built up level by
    level from all parts of the candidates.

    An occurrence is the tid, the number of its set and that of the set without its last item; numbers ascend with the sets."""
    numbers = {level: cut(encode.fit(_all_parts(cands, level, k), "items").select(F.col("code").alias("p"), F.col("item").alias("items"))) for level in range(1, k + 1)}
    own = numbers[1].select(F.col("items")[0].alias("item"), "p")
    rows = t.join(small(own, numbers[1]), "item").select("tid", "p", F.lit(0).alias("head"))
    for level in range(2, k + 1):
        part = lambda name, value, level=level: numbers[level - 1].select(F.col("p").alias(name), F.col("items").alias(value))
        sets = numbers[level].select("p", F.slice("items", 1, level - 1).alias("a"), F.concat(F.slice("items", 1, level - 2), F.slice("items", level, 1)).alias("b"))
        pairs = cut(sets.join(small(part("left", "a"), numbers[level - 1]), "a").join(small(part("right", "b"), numbers[level - 1]), "b").select("left", "right", F.col("p").alias("both")))
        left, right = rows.select("tid", F.col("p").alias("left"), "head"), rows.select("tid", F.col("p").alias("right"), F.col("head").alias("other"))
        # by xor, as an equality would become a key of the join and shuffle the occurrences by it
        near = left.join(right, "tid").where((F.col("left") < F.col("right")) & (F.col("head").bitwiseXOR(F.col("other")) == 0))
        rows = near.join(small(pairs), ["left", "right"]).select("tid", F.col("both").alias("p"), F.col("left").alias("head"))
    return rows.groupBy("p").agg(F.count("*").alias("support")).join(small(numbers[k]), "p").select("items", "support")


def _all_parts(cands: DataFrame, level: int, k: int) -> DataFrame:
    """All sets of ``level`` items inside candidates."""
    picks = [F.array(*[_item(j) for j in c]) for c in combinations(range(k), level)]
    return cands.select(F.explode(F.array(*picks)).alias("items"))
