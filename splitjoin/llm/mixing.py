"""Mixing sources to target weights, with DataFrame functions only.

A source's target is a share of a word budget by weight, stopped at a multiple of the source's size; what
is cut off goes to the others by weight. Inside a source every document has a fixed hash. Words are summed
by source and by the leading bits of the hash; the running sum names the bucket where a budget ends; only
that bucket is summed again by its next bits, and so on until one hash is left. A document is then taken by
comparing its hash with its source's threshold: nothing is sorted, and a smaller budget takes a subset of
what a larger one takes. Rows of one id and size have one hash; where a budget ends among them, they are told
apart by a second hash, of their place in the table, and refined by its bits in the same way.

Defined cases: null text has size 0; a null source is a source of its own, last in order; of rows of one id and
size (repeated rows, or null ids) as many are taken as come nearest to the budget, so a rerun over a stored table
gives the same rows; a source of size 0 has target 0; an empty table gives an empty result; other columns are
ignored.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import broadcast_if_small, drop_written, written

WORD = r"[^\x20\x09-\x0D]+"
HASH_BITS = 60
LEVEL_BITS = 12


def word_count(text) -> F.Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def id_hash(*cols) -> F.Column:
    """60 bits of md5, the same in any SQL engine."""
    joined = F.concat_ws("|", *[F.coalesce(F.col(c).cast("string"), F.lit("")) for c in cols])
    return F.conv(F.substring(F.md5(joined), 1, HASH_BITS // 4), 16, 10).cast("long")


def source_targets(sizes: DataFrame, shares: list[float], weights: list[float], stop: float) -> DataFrame:
    """One row for each source and budget: target words, whole copies and the words still to be found.

    ``sizes``: source, source_size; one row a source, so the windows below see the sources, not the documents.
    """
    total = Window.partitionBy()
    ranked = (
        sizes.withColumn("nth", F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last())))
        .withColumn("weight", F.element_at(F.array(*map(F.lit, map(float, weights))), ((F.col("nth") - 1) % len(weights) + 1).cast("int")))
        .withColumn("ceiling", F.col("source_size") * F.lit(float(stop)))
        .withColumn("all_words", F.sum("source_size").over(total))
        .withColumn("all_weight", F.sum("weight").over(total))
        .withColumn("fills_at", F.col("ceiling") / F.col("weight"))
    )
    before = Window.orderBy("fills_at", "nth").rowsBetween(Window.unboundedPreceding, -1)
    ranked = ranked.withColumn("ceiling_before", F.coalesce(F.sum("ceiling").over(before), F.lit(0.0))).withColumn(
        "weight_before", F.coalesce(F.sum("weight").over(before), F.lit(0.0))
    )
    budgets = F.array(*[F.struct(F.lit(i).alias("budget"), F.lit(float(s)).alias("share")) for i, s in enumerate(shares)])
    rows = ranked.withColumn("b", F.explode(budgets)).select("*", "b.budget", "b.share").drop("b")
    rows = rows.withColumn("level", (F.col("all_words") * F.col("share") - F.col("ceiling_before")) / (F.col("all_weight") - F.col("weight_before")))
    full = F.col("fills_at") <= F.col("level")
    rows = rows.withColumn("open_level", F.max(F.when(~full, F.col("level"))).over(Window.partitionBy("budget")))
    rows = rows.withColumn("target", F.when(full, F.col("ceiling")).otherwise(F.col("weight") * F.col("open_level")))
    rows = rows.withColumn("whole", F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(F.lit(0)).cast("int"))
    return rows.select(
        "source", "budget", "source_size", "target", "whole", (F.col("target") - F.col("whole") * F.col("source_size")).alias("need")
    )


def place_hash() -> F.Column:
    """60 bits that tell the rows of a stored table apart."""
    return F.shiftrightunsigned(F.xxhash64(F.monotonically_increasing_id()), 64 - HASH_BITS)


def _refined(rows: DataFrame, state: DataFrame, by: list[str], h: str) -> DataFrame:
    """source, budget, need, words, hash, n: the hash where each budget of ``state`` ends, what it still needs there, and its rows.

    Buckets of ``h`` are summed level by level; only the bucket in which a budget ends is looked into again.
    """
    state, shift, done = state.withColumn("prefix", F.lit(0).cast("long")), HASH_BITS, []
    while shift > 0:
        step = min(LEVEL_BITS, shift)
        below = shift - step
        held = state.select(*[F.col(c).alias(f"of_{c}") for c in by], *[c for c in ("budget", "need", "prefix") if c not in by])
        same = F.shiftright(h, shift) == F.col("prefix")
        for c in by:
            same = same & F.col(c).eqNullSafe(F.col(f"of_{c}"))
        inside = rows.where("size > 0").join(broadcast_if_small(held), same, "inner")
        sums = inside.groupBy("source", "budget", "need", F.shiftright(h, below).alias("bucket")).agg(
            F.sum("size").alias("words"), F.min(h).alias("hash"), F.max(h).alias("most"), F.count(F.lit(1)).alias("n")
        )
        run = Window.partitionBy("source", "budget").orderBy("bucket")
        past = sums.withColumn("upto", F.sum("words").over(run)).where(F.col("upto") > F.col("need"))
        first = past.withColumn("nth", F.row_number().over(run)).where("nth = 1")
        level = written(
            first.select(
                "source", "budget", (F.col("need") - (F.col("upto") - F.col("words"))).alias("need"), F.col("bucket").alias("prefix"),
                "words", "hash", "n", (F.col("hash") == F.col("most")).alias("single"),
            ),
            "mix-level",
        )
        done.append(level.where("single"))
        state = level.where("not single").select("source", "budget", "need", "prefix")
        shift = below
        if not state.take(1):
            break
    found = done[0]
    for d in done[1:]:
        found = found.unionByName(d)
    return found.select("source", "budget", "need", "words", "hash", "n")


def thresholds(slim: DataFrame, targets: DataFrame) -> DataFrame:
    """``targets`` with columns ``threshold`` and ``place``: a row is taken once more if its two hashes are below them."""
    ends = _refined(slim, targets.select("source", "budget", "need"), ["source"], "h")
    nearest = F.when(F.col("need") * 2 >= F.col("words"), 1).otherwise(0)
    found = ends.where("n = 1").select("source", "budget", (F.col("hash") + nearest).alias("edge"), F.lit(0).cast("long").alias("at"))
    ties = ends.where("n > 1")
    if ties.take(1):
        of = broadcast_if_small(ties.select(F.col("source").alias("of"), "budget", "hash"))
        rows = slim.join(of, F.col("source").eqNullSafe(F.col("of")) & (F.col("h") == F.col("hash")), "inner").select("source", "budget", "size", "place")
        inner = _refined(rows, ties.select("source", "budget", "need"), ["source", "budget"], "place")
        inner = inner.select(F.col("source").alias("of"), F.col("budget").alias("for"), (F.col("hash") + nearest).alias("at"))
        joined = ties.join(inner, F.col("source").eqNullSafe(F.col("of")) & (F.col("budget") == F.col("for")))
        found = found.unionByName(joined.select("source", "budget", F.col("hash").alias("edge"), "at"))
    found = found.select(F.col("source").alias("of"), F.col("budget").alias("for_budget"), "edge", "at")
    joined = targets.join(found, F.col("source").eqNullSafe(F.col("of")) & (F.col("budget") == F.col("for_budget")), "left")
    return joined.select(*targets.columns, *[F.coalesce(c, F.lit(0)).cast("long").alias(name) for c, name in (("edge", "threshold"), ("at", "place"))])


def _plan(docs: DataFrame, shares, weights, stop: float, id_col: str) -> tuple[DataFrame, DataFrame]:
    """(id, source, size, h, place of each row; a row for each source and budget with its targets and thresholds)."""
    slim = docs.select(F.col(id_col).alias("id"), "source", word_count(F.col("text")).alias("size"), place_hash().alias("place"))
    slim = written(slim.withColumn("h", id_hash("id", "size")), "mix-sizes")
    sizes = slim.groupBy("source").agg(F.sum("size").alias("source_size"))
    targets = written(source_targets(sizes, list(shares), list(weights), stop), "mix-targets")
    plan = written(thresholds(slim, targets), "mix-plan")
    drop_written(targets)
    return slim, plan


def _copies(h: str, place: str) -> F.Column:
    below = (F.col(h) < F.col("threshold")) | ((F.col(h) == F.col("threshold")) & (F.col(place) < F.col("end_place")))
    return F.col("whole") + below.cast("int")


def mix(docs: DataFrame, shares=(1.5,), weights=(5.0, 2.0, 1.0), stop: float = 2.0, id_col: str = "doc_id") -> DataFrame:
    """A row for each document and budget: id, size, source_size, target, taken (= copies x size), copies, budget."""
    slim, plan = _plan(docs, shares, weights, stop, id_col)
    small = broadcast_if_small(plan.withColumnsRenamed({"source": "of", "place": "end_place"}))
    out = slim.join(small, F.col("source").eqNullSafe(F.col("of")), "inner").withColumn("copies", _copies("h", "place"))
    return out.select(F.col("id").alias(id_col), "size", "source_size", "target", (F.col("size") * F.col("copies")).alias("taken"), "copies", "budget")


def mixed_documents(docs: DataFrame, share: float = 1.5, weights=(5.0, 2.0, 1.0), stop: float = 2.0, id_col: str = "doc_id") -> DataFrame:
    """The rows of ``docs``, each as often as the mix of one budget takes it."""
    _, plan = _plan(docs, (share,), weights, stop, id_col)
    small = broadcast_if_small(plan.select(F.col("source").alias("of"), "whole", "threshold", F.col("place").alias("end_place")))
    row = F.struct(*[F.col(c) for c in docs.columns]).alias("row")
    keyed = docs.select(row, F.col("source").alias("from"), F.col(id_col).alias("id"), word_count(F.col("text")).alias("size"), place_hash().alias("place"))
    rows = keyed.withColumn("h", id_hash("id", "size")).join(small, F.col("from").eqNullSafe(F.col("of")), "inner").withColumn("copies", _copies("h", "place"))
    return rows.where("copies > 0").select("row", F.explode(F.expr("sequence(1, copies)"))).select("row.*")
