"""Mixing sources to target weights by systematic sampling.

Within a source every document expects target/size copies. The documents are laid end to end by falling size, their
expected copies are prefix-summed, one random offset is added, and a document is emitted once for each whole number
that its stretch crosses. Falling size keeps the words taken within about one document of the target.

The prefix sum is exact without a window over a source: documents fall into (source, size class, bucket) cells, and a rank
within the cell is added to the rows of the source's larger classes and of the class's earlier buckets. A hot source's
window is its classes, a few hundred, a hot class's its 1021 buckets, and a cell holds a thousandth of a class.

Defined results: a null text has size 0 and is never taken; a null source is a source of its own, last in order; a
source whose documents are all empty has target 0; repeated rows are separate documents; an empty table gives an empty
result; extra columns are ignored by `mix` and kept by `mixed_documents`.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from planpress.llm.names import unused
from planpress.session import stage

WEIGHTS = (5, 2, 1)
LIMIT = 3
BUCKETS = 1021
WORD = r"[^\x20\x09-\x0D]+"


def words_of(text: Column) -> Column:
    """Number of words; splitting at white space counts without building the words twice."""
    trimmed = F.regexp_replace(F.coalesce(text, F.lit("")), r"^[\x20\x09-\x0D]+|[\x20\x09-\x0D]+$", "")
    return F.when(trimmed == "", F.lit(0)).otherwise(F.size(F.split(trimmed, r"[\x20\x09-\x0D]+", -1))).cast("long")


def size_class(size: Column) -> Column:
    """Sizes of 16 steps per doubling, from integers alone so that every engine agrees."""
    bits = F.length(F.bin(size))
    lead = F.call_function("shiftright", size, F.greatest(bits - 5, F.lit(0)))
    return bits * 16 + (lead % 16).cast("int")


def targets(records: DataFrame, weights: tuple[int, ...] = WEIGHTS, limit: int = LIMIT) -> DataFrame:
    """Words wanted of each source.

    A source is capped when its share at the water level exceeds limit times its size. Sorted by size over weight the
    capped ones come first, so running sums give the level at which none is above; no loop is needed.
    """
    sizes = records.groupBy("source").agg(F.sum("size").alias("source_size"))
    by_name = Window.orderBy(F.col("source").asc_nulls_last())
    by_need = Window.orderBy((F.col("source_size") / F.col("weight")), F.col("source").asc_nulls_last())
    before = by_need.rowsBetween(Window.unboundedPreceding, -1)
    whole = Window.partitionBy()
    wheel = F.array(*[F.lit(w) for w in weights])
    ranked = sizes.withColumn("place", F.row_number().over(by_name) - 1).withColumn(
        "weight", F.element_at(wheel, (F.col("place") % len(weights) + 1).cast("int"))
    )
    levels = (
        ranked.withColumn("total", F.sum("source_size").over(whole))
        .withColumn("rest", F.col("total") - limit * F.coalesce(F.sum("source_size").over(before), F.lit(0)))
        .withColumn("weights", F.sum("weight").over(whole) - F.coalesce(F.sum("weight").over(before), F.lit(0)))
        .withColumn("over", F.col("weight") * F.col("rest") > limit * F.col("source_size") * F.col("weights"))
    )
    # The first source that is not above sets the level for itself and all after it.
    first = F.struct((F.col("source_size") / F.col("weight")).alias("need"), F.col("place"), F.col("rest"), F.col("weights"))
    level = F.min(F.when(~F.col("over"), first)).over(whole)
    return levels.withColumn("level", level).select(
        "source",
        "place",
        "source_size",
        F.when(
            F.col("level").isNotNull() & (F.col("weight") * F.col("level.rest") <= limit * F.col("source_size") * F.col("level.weights")),
            (F.col("weight") * F.col("level.rest")).cast("double") / F.col("level.weights"),
        )
        .otherwise((limit * F.col("source_size")).cast("double"))
        .alias("target"),
    )


def offset_of(source: Column, seed: int) -> Column:
    """One number in [0, 1) per source and seed, a multiple of 2^-20 so that sums with it stay exact."""
    digest = F.md5(F.concat(F.lit(f"{seed}:"), F.coalesce(source, F.lit("\u0000null"))))
    return F.conv(F.substring(digest, 1, 5), 16, 10).cast("double") / F.lit(1048576.0)


def plan_copies(records: DataFrame, seed: int = 7, weights=WEIGHTS, limit: int = LIMIT) -> DataFrame:
    """records (doc_id, source, size and any others) with source_size, target and copies."""
    celled = records.withColumn("class", size_class(F.col("size"))).withColumn(
        "bucket", F.coalesce(F.pmod(F.col("doc_id"), F.lit(BUCKETS)), F.lit(0)).cast("int")
    )
    cells = celled.groupBy("source", "class", "bucket").agg(F.count(F.lit(1)).alias("rows"))
    # Rows of the larger classes of a source, then of the earlier buckets of a class: neither sum sees more than a thousand or so.
    larger = Window.partitionBy("source").orderBy(F.col("class").desc()).rowsBetween(Window.unboundedPreceding, -1)
    earlier = Window.partitionBy("source", "class").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    goals = targets(records, weights, limit)
    classes = cells.groupBy("source", "class").agg(F.sum("rows").alias("rows")).withColumn("above", F.coalesce(F.sum("rows").over(larger), F.lit(0)))
    classes = classes.join(goals, classes["source"].eqNullSafe(goals["source"])).select(
        classes["source"].alias("s"), F.col("class").alias("c"), "above", "source_size", "target"
    )
    starts = (
        cells.withColumn("within", F.coalesce(F.sum("rows").over(earlier), F.lit(0)))
        .join(classes, F.col("source").eqNullSafe(F.col("s")) & (F.col("class") == F.col("c")))
        .select("s", "c", F.col("bucket").alias("b"), (F.col("above") + F.col("within")).alias("before"), "source_size", "target")
    )
    rank = Window.partitionBy("source", "class", "bucket").orderBy("doc_id", "size")
    ranked = celled.withColumn("rank", F.row_number().over(rank))
    share = F.col("target") / F.nullif(F.col("source_size"), F.lit(0))
    upto = lambda k: F.floor(k * share + offset_of(F.col("source"), seed))
    copies = F.when(
        F.col("size") > 0,
        F.least(upto(F.col("before") + F.col("rank")) - upto(F.col("before") + F.col("rank") - 1), F.lit(limit)),
    ).otherwise(F.lit(0))
    return (
        ranked.join(
            starts,
            ranked["source"].eqNullSafe(F.col("s")) & (F.col("class") == F.col("c")) & (F.col("bucket") == F.col("b")),
        )
        .withColumn("copies", copies.cast("long"))
        .drop("class", "bucket", "rank", "before", "s", "c", "b")
    )


def mix(docs: DataFrame, seed: int = 7, weights=WEIGHTS, limit: int = LIMIT) -> DataFrame:
    """Per document: size, its source's size and target, and the words that the mix takes of it."""
    records = stage(docs.select("doc_id", "source", words_of(F.col("text")).alias("size")), "mix_records")
    return plan_copies(records, seed, weights, limit).select(
        "doc_id",
        "size",
        "source_size",
        "target",
        (F.col("copies") * F.col("size")).alias("taken"),
        "source",
        "copies",
    )


def mixed_documents(docs: DataFrame, seed: int = 7, weights=WEIGHTS, limit: int = LIMIT) -> DataFrame:
    """The mix itself: every document as often as it is emitted, with its own columns.

    Copies are planned on narrow rows; texts move once, to meet them. Rows that are the same in all columns are one row
    with the sum of their copies.
    """
    identity, times, copies = unused(docs, "identity", "times", "copies")
    whole = F.xxhash64(*docs.columns)
    records = stage(docs.select("doc_id", "source", words_of(F.col("text")).alias("size"), whole.alias("identity")), "mix_rows")
    planned = plan_copies(records, seed, weights, limit).groupBy("doc_id", "identity")
    found = planned.agg(F.count(F.lit(1)).alias("n"), F.sum("copies").alias("c")).where("c > 0")
    found = found.select(F.col("doc_id").alias("d"), F.col("identity").alias(identity), F.col("n").alias(times), F.col("c").alias(copies))
    rows = docs.withColumn(identity, whole)
    met = rows.join(found, (rows[identity] == found[identity]) & rows["doc_id"].eqNullSafe(found["d"]))
    met = met.select(*[rows[c] for c in rows.columns], times, copies)
    same = met.where(F.col(times) > 1).dropDuplicates(["doc_id", identity])
    emitted = met.where(F.col(times) == 1).unionByName(same)
    return emitted.select(*docs.columns, F.explode(F.sequence(F.lit(1).cast("long"), F.col(copies))).alias(times)).drop(times)
