"""Queries over sources, sinks, functions and table functions around the methods."""

from __future__ import annotations

from pyspark.sql import functions as F

from planpress.catalogue import query
from planpress.functions import exprs as E
from planpress.functions import udfs
from planpress.plans import cost, families, knowledge
from planpress.plans.execute import decompress, execute, read_compressed, verify, write_compressed
from planpress.plans.plan import CompressionPlan, Operator, parse_plan
from planpress.session import scratch, stage
from planpress.sources import pagesource
from planpress.sources import workloads as W

O = Operator.of  # noqa: E741


# --- encoded values --------------------------------------------------------------------------------------------------


@query("SELECT l_orderkey, l_linenumber, UPPER(LPAD(TO_HEX(l_partkey), 8, '0')) AS code, l_partkey AS back FROM lineitem")
def enc_offset_bytes(spark, sf_dir):
    """Offsets in whole bytes, and back."""
    code = E.offset_bytes(F.col("l_partkey"), 0, 4)
    return spark.read.parquet(f"{sf_dir}/lineitem.parquet").select("l_orderkey", "l_linenumber", F.hex(code).alias("code"), E.offset_back(code, 0).alias("back"))


@query("SELECT CAST(FLOOR(o_totalprice / 10000) AS INT) AS bin, COUNT(*) AS n FROM orders WHERE o_totalprice <= 639999 GROUP BY 1")
def know_histogram(spark, sf_dir):
    """Rows in stretches of ten thousand."""
    found = knowledge.histogram(spark.read.parquet(f"{sf_dir}/orders.parquet"), "o_totalprice", 0, 639_999, 64)
    return spark.createDataFrame([(k, n) for k, n in enumerate(found) if n], "bin int, n long")


@query("SELECT event_id, CASE WHEN event_id % 100 = 7 THEN user_id + 1000000007 ELSE user_id END AS user_id FROM events")
def rt_histogram_patched(spark, sf_dir):
    """An offset that spans the dense part of a histogram only: the rest is patched, and nothing is lost."""
    ev = spark.read.parquet(f"{sf_dir}/events.parquet")
    far = F.when(F.col("event_id") % 100 == 7, F.col("user_id") + 1_000_000_007).otherwise(F.col("user_id"))
    df = stage(ev.select("event_id", far.alias("user_id")), "far")
    facts = knowledge.facts_from_data(df).of("user_id")
    low, high = knowledge.dense_range(knowledge.histogram(df, "user_id", facts.low, facts.high, 4096), facts.low, facts.high, 0.95)
    if (high - low).bit_length() >= (facts.high - facts.low).bit_length():
        raise AssertionError("the histogram tells nothing")
    return decompress(execute(CompressionPlan.of(O("offset", "user_id", base=low, width=(high - low).bit_length())), df, ("event_id",)))


# --- plans -----------------------------------------------------------------------------------------------------------

_SUPPLIER = CompressionPlan.of(
    O("sorted_normalize", "s_suppkey", "n_name", "s_phone", keys=["s_suppkey"]),
    O("offset", "s_suppkey", base=0),
    O("calendar", "l_shipdate", ref="o_orderdate", months=3),
    O("nibble", "revenue", alphabet="0123456789."),
    O("lz77", "revenue", granularity="COLUMN"),
)


@query("SELECT 'lz77[revenue](nibble[revenue](calendar[l_shipdate](offset[s_suppkey](sorted_normalize[s_suppkey,n_name,s_phone](T)))))' AS plan, true AS reads_back")
def plan_text(spark, sf_dir):
    """A plan's text form and its parser."""
    return spark.createDataFrame([(_SUPPLIER.short(), parse_plan(_SUPPLIER.render()) == _SUPPLIER)], "plan string, reads_back boolean")


@query("SELECT * FROM (VALUES (0, 1), (3, 4)) t(early, late)")
def plan_precedence(spark, sf_dir):
    """Operators whose order matters: those that share a column."""
    return spark.createDataFrame(sorted(_SUPPLIER.precedence()), "early int, late int")


@query("SELECT true AS moved_is_equal, false AS turned_is_equal")
def plan_equivalence(spark, sf_dir):
    """Operators without a common column may change places, others not."""
    a, b, c, d, e = _SUPPLIER.ops
    moved, turned = CompressionPlan.of(d, a, c, b, e), CompressionPlan.of(a, b, c, e, d)
    return spark.createDataFrame([(_SUPPLIER.equivalent(moved), _SUPPLIER.equivalent(turned))], "moved_is_equal boolean, turned_is_equal boolean")


@query("SELECT * FROM (VALUES ('l_shipdate,o_orderdate'), ('n_name,s_phone,s_suppkey'), ('revenue')) t(branch)")
def plan_branches(spark, sf_dir):
    return spark.createDataFrame([(",".join(b),) for b in _SUPPLIER.branches()], "branch string")


@query(W.WORKLOADS["w10"].sql)
def rt_bushy(spark, sf_dir):
    """Rows from the bushy mode, after it gave the pipelined mode's bytes."""
    df = stage(W.result(spark, sf_dir, "w10"), "bushy")
    ops = [O("sorted_normalize", "c_custkey", "c_name", "c_acctbal", "n_name", keys=("c_custkey",)), *(O("lz77", c) for c in df.columns)]
    bushy, other = (execute(CompressionPlan.of(*ops), df, ("c_custkey",), mode=m, partitions=1) for m in ("bushy", "pipelined"))
    if not bushy.pages.exceptAll(other.pages).isEmpty():
        raise AssertionError("bushy and pipelined pages differ")
    return decompress(bushy)


@query(W.WORKLOADS["w10"].sql)
def rt_none_w10(spark, sf_dir):
    """Pages without any operator."""
    return families.build("NONE", W.result(spark, sf_dir, "w10"), None, None, ("c_custkey",)).rows()


@query("SELECT true AS ok, CAST(0 AS BIGINT) AS missing, CAST(0 AS BIGINT) AS extra")
def verify_round_trip(spark, sf_dir):
    df = stage(W.result(spark, sf_dir, "w10"), "verified")
    return verify(_packed(spark, sf_dir), df)


@query(
    "SELECT true AS nothing_costs_nothing, true AS compressing_takes_time, true AS smaller_is_sent_faster, true AS storage_saved, true AS single_tuples_favour_fine, true AS sequence_below_random"
)
def cost_components(spark, sf_dir):
    """The parts of the cost model for two plans of two columns of lineitem, under each client."""
    facts, net = knowledge.facts_from_data(spark.read.parquet(f"{sf_dir}/lineitem.parquet").select("l_partkey", "l_suppkey")), cost.Network()
    spans = {c: (x.low, (x.high - x.low).bit_length()) for c, x in facts.columns.items()}
    fine, coarse = CompressionPlan.of(*(O("offset", c, base=b, width=w) for c, (b, w) in spans.items())), CompressionPlan.of(*(O("lz77", c) for c in spans))

    def of(plan, client=None, weights=None):
        return cost.plan_cost(plan, facts, client or cost.ClientProfile(), net, weights or cost.Weights.end_to_end())

    random, sequence = (cost.ClientProfile(mode, "tuple", 1000, on_demand=True) for mode in ("random", "sequential"))
    touched = {(n, c.mode): cost.touched_bytes(facts, p, c) for n, p in (("fine", fine), ("coarse", coarse)) for c in (random, sequence)}
    row = (
        of(CompressionPlan()).cost == 0,
        of(coarse, weights=cost.Weights(1, 0, 0, 0)).cost > 0,
        of(fine, weights=cost.Weights.network()).cost < 0,
        of(fine, random, cost.Weights(0, 0, 0, 1)).cost < 0,
        touched["fine", "random"] < touched["coarse", "random"],
        touched["coarse", "sequential"] <= touched["coarse", "random"],
    )
    names = ("nothing_costs_nothing", "compressing_takes_time", "smaller_is_sent_faster", "storage_saved", "single_tuples_favour_fine", "sequence_below_random")
    return spark.createDataFrame([row], ", ".join(f"{n} boolean" for n in names))


# --- sources and sinks -----------------------------------------------------------------------------------------------

_MIXED = "SELECT s_suppkey, s_name, s_acctbal, s_phone FROM su"


def _through(form: str):
    def run(spark, sf_dir):
        df = W.run_sql(spark, sf_dir, W.Workload("", _MIXED, ()).sql)
        path = scratch(spark, f"sink_{form}")
        df.write.options(header="true", escape='"', quoteAll="true").format(form).save(path) if form == "csv" else df.write.format(form).save(path)
        reader = spark.read.schema(df.schema).options(header="true", escape='"') if form == "csv" else spark.read.schema(df.schema)
        return reader.format(form).load(path)

    return run


for _form in ("csv", "json", "orc", "parquet"):
    query(W.Workload("", _MIXED, ()).sql, f"io_{_form}")(_through(_form))


@query("SELECT s_name FROM supplier")
def io_text(spark, sf_dir):
    path = scratch(spark, "sink_text")
    spark.read.parquet(f"{sf_dir}/supplier.parquet").select("s_name").write.text(path)
    return spark.read.text(path).select(F.col("value").alias("s_name"))


def _packed(spark, sf_dir):
    df = W.result(spark, sf_dir, "w10")
    plan = CompressionPlan.of(O("sorted_normalize", "c_custkey", "c_name", "c_acctbal", "n_name", keys=("c_custkey",)), O("affix_int", "c_name", prefix="Customer#", digits=9))
    return execute(plan, df, ("c_custkey",))


@query(W.WORKLOADS["w10"].sql)
def io_compressed(spark, sf_dir):
    """A compressed table written, read, and decoded."""
    path = scratch(spark, "sink_pages")
    write_compressed(_packed(spark, sf_dir), path)
    return decompress(read_compressed(spark, path))


@query(W.WORKLOADS["w10"].sql)
def io_data_source(spark, sf_dir):
    """The same through the data source."""
    path = scratch(spark, "source_pages")
    write_compressed(_packed(spark, sf_dir), path)
    pagesource.register(spark)
    return spark.read.format("planpress").load(path)


@query("SELECT 40 AS n, true AS whole")
def st_rate(spark, sf_dir):
    """The rate source through a frozen plan: as many rows as asked for, none lost or twice."""
    from planpress.streaming import frames

    stream = spark.readStream.format("rate-micro-batch").option("rowsPerBatch", 20).option("numPartitions", 2).load()
    sample = spark.createDataFrame([(k,) for k in range(50)], "value long")
    out, check = [], scratch(spark, "rate_check")
    frozen = frames.FrozenPlan.fit(sample)

    def write(batch, number):
        out.append(stage(decompress(frozen.compress(batch.select("value"), ("value",))), "rate"))

    # The source never ends: each run takes one batch and is stopped while it waits, the second goes on from the first.
    for batches in (1, 2):
        running = stream.writeStream.foreachBatch(write).option("checkpointLocation", check).trigger(processingTime="1 hour").start()
        while len(out) < batches and running.isActive:
            running.awaitTermination(1)
        while running.status["isTriggerActive"]:
            running.awaitTermination(1)
        running.stop()
    return out[0].unionByName(out[1]).agg(F.count(F.lit(1)).cast("int").alias("n"), ((F.count_distinct("value") == 40) & (F.max("value") == 39)).alias("whole"))


# --- functions in SQL ------------------------------------------------------------------------------------------------


@query("SELECT item_id, true AS lz77, true AS lz78, true AS huffman, true AS arithmetic FROM benchmark")
def fn_byte_codecs(spark, sf_dir):
    """Every scalar codec gives back its bytes."""
    udfs.register(spark)
    df = spark.read.parquet(f"{sf_dir}/benchmark.parquet").select("item_id", F.encode("text", "UTF-8").alias("b"), udfs.char_table(F.col("text")).alias("t"))
    packed = df.select("item_id", "b", "t", udfs.pp_lz77("b").alias("x"), udfs.pp_lz78("b").alias("y"), udfs.pp_huffman("b", "t").alias("h"), udfs.pp_arith("b", "t").alias("a"))
    same = lambda c, n: (c == F.col("b")).alias(n)
    return packed.select(
        "item_id", same(udfs.pp_unlz77("x"), "lz77"), same(udfs.pp_unlz78("y"), "lz78"), same(udfs.pp_unhuffman("h", "t"), "huffman"), same(udfs.pp_unarith("a", "t"), "arithmetic")
    )


@query(
    "SELECT nation, ROUND(-SUM(p * LN(p) / LN(2)), 6) AS bits FROM (SELECT nation, c, COUNT(*) * 1.0 / SUM(COUNT(*)) OVER (PARTITION BY nation) AS p FROM"
    " (SELECT s_nationkey AS nation, UNNEST(STRING_SPLIT(s_name, '')) AS c FROM supplier) x GROUP BY nation, c) y GROUP BY nation"
)
def fn_group_entropy(spark, sf_dir):
    su = spark.read.parquet(f"{sf_dir}/supplier.parquet").select(F.col("s_nationkey").alias("nation"), F.encode("s_name", "UTF-8").alias("b"))
    return su.groupBy("nation").agg(F.round(udfs.pp_group_entropy("b"), 6).alias("bits"))


@query("SELECT p_brand, COUNT(DISTINCT p_type) AS runs FROM part GROUP BY p_brand")
def fn_run_count(spark, sf_dir):
    """Runs of a sorted group."""
    p = spark.read.parquet(f"{sf_dir}/part.parquet").select("p_brand", "p_type")
    return p.repartition("p_brand").sortWithinPartitions("p_brand", "p_type").groupBy("p_brand").agg(udfs.pp_run_count("p_type").alias("runs"))


@query("SELECT event_id, user_id, event_type FROM events")
def rt_encode_page(spark, sf_dir):
    """Pages that are groups already."""
    ev = spark.read.parquet(f"{sf_dir}/events.parquet").select("event_id", "user_id", "event_type", F.expr("event_id div 1000").alias("page"))
    plan = CompressionPlan.of(O("offset", "user_id", base=0), O("group_equal", "event_type"))
    return decompress(udfs.encode_pages(ev, plan, "page"))


@query("SELECT * FROM (VALUES ('s_name'), ('s_nationkey'), ('s_suppkey')) t(col_set)")
def fn_blocks(spark, sf_dir):
    """The block relation by a table function in a lateral join."""
    _pages_view(spark, sf_dir)
    return spark.sql("SELECT DISTINCT col_set FROM pp_pages, LATERAL pp_blocks(blobs) WHERE n_bytes = octet_length(payload)")


@query("SELECT s_name AS value FROM supplier")
def fn_decode(spark, sf_dir):
    """A page's values by a table function: the block of one column only."""
    _pages_view(spark, sf_dir)
    return spark.sql("SELECT value FROM pp_pages, LATERAL pp_decode(spec, n_rows, blobs, array('s_name'))")


def _pages_view(spark, sf_dir):
    udfs.register(spark)
    df = spark.read.parquet(f"{sf_dir}/supplier.parquet").select("s_suppkey", "s_name", "s_nationkey")
    table = execute(CompressionPlan.of(O("affix_int", "s_name", prefix="Supplier#", digits=9), O("offset", "s_nationkey", base=0)), df)
    pages = table.pages.select("n_rows", udfs.page_blobs(table), F.lit(udfs.page_spec(table)).alias("spec"))
    stage(pages, "blocks").createOrReplaceTempView("pp_pages")


@query("SELECT p_partkey, ROUND(SQRT(p_retailprice), 6) AS root, ROUND(LN(p_size + 1), 6) AS log, CAST(p_size % 7 AS INT) AS rest, CAST(FLOOR(p_retailprice / 100) AS BIGINT) AS whole FROM part")
def fn_math(spark, sf_dir):
    p = spark.read.parquet(f"{sf_dir}/part.parquet")
    return p.select(
        "p_partkey",
        F.round(F.sqrt("p_retailprice"), 6).alias("root"),
        F.round(F.log(F.col("p_size") + 1), 6).alias("log"),
        (F.col("p_size") % 7).alias("rest"),
        F.floor(F.col("p_retailprice") / 100).alias("whole"),
    )


@query("SELECT p_brand, COUNT(DISTINCT p_size) AS n, CAST(SUM(DISTINCT p_size) AS BIGINT) AS total, CAST(MAX(p_size) AS INT) AS top, CAST(MIN(p_size) AS INT) AS low FROM part GROUP BY p_brand")
def fn_arrays_and_maps(spark, sf_dir):
    """Collections of few values: arrays, maps and structs by built-in functions."""
    sizes = spark.read.parquet(f"{sf_dir}/part.parquet").select("p_brand", "p_size").distinct().groupBy("p_brand").agg(F.array_sort(F.collect_list("p_size")).alias("a"))
    held = sizes.withColumn("m", F.map_from_arrays(F.transform("a", lambda x: x.cast("string")), "a")).withColumn("s", F.struct(F.array_max("a").alias("top"), F.get("a", F.lit(0)).alias("low")))
    total = F.aggregate(F.map_values("m"), F.lit(0).cast("bigint"), lambda x, y: x + y)
    return held.select("p_brand", F.size("a").cast("long").alias("n"), total.alias("total"), "s.top", "s.low")


@query("SELECT COUNT(DISTINCT l_suppkey) AS n FROM lineitem")
def fn_bitmaps(spark, sf_dir):
    """Distinct numbers by bitmaps: a bucket's bitmap has a fixed size, and bitmaps add up."""
    li = spark.read.parquet(f"{sf_dir}/lineitem.parquet")
    held = li.groupBy(F.bitmap_bucket_number("l_suppkey").alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("l_suppkey")).alias("b"))
    return held.agg(F.sum(F.bitmap_count("b")).alias("n"))


@query("SELECT event_id, CAST(json_extract_string(props, '$.k') AS STRING) AS k FROM events")
def fn_variant(spark, sf_dir):
    ev = spark.read.parquet(f"{sf_dir}/events.parquet")
    return ev.select("event_id", F.variant_get(F.parse_json("props"), "$.k", "string").alias("k"))


@query("SELECT true AS near, true AS same_again, true AS without_repeats FROM (SELECT 1) x")
def op_sample(spark, sf_dir):
    """A tenth of the rows, the same for the same seed; and rows by a hash of their key."""
    od = spark.read.parquet(f"{sf_dir}/orders.parquet").select("o_orderkey")
    n, one, two = od.count(), od.sample(0.1, 5), od.sample(0.1, 5)
    hashed = od.where(F.pmod(F.xxhash64("o_orderkey"), F.lit(10)) == 0).count()
    near = all(0.06 * n < x < 0.14 * n for x in (one.count(), hashed))
    return spark.createDataFrame([(near, one.exceptAll(two).isEmpty(), one.distinct().count() == one.count())], "near boolean, same_again boolean, without_repeats boolean")


@query("SELECT l_suppkey, MAX(l_comment) AS last, COUNT(*) AS n FROM (SELECT l_suppkey, l_returnflag || l_linestatus AS l_comment FROM lineitem) x GROUP BY l_suppkey")
def op_sort_aggregate(spark, sf_dir):
    """Texts as aggregates: sorted groups, as they don't fit fixed places."""
    li = spark.read.parquet(f"{sf_dir}/lineitem.parquet").select("l_suppkey", F.concat("l_returnflag", "l_linestatus").alias("t"))
    return li.groupBy("l_suppkey").agg(F.max("t").alias("last"), F.count(F.lit(1)).alias("n"))


@query("SELECT o_custkey, STRING_AGG(o_orderstatus, '' ORDER BY o_orderkey) AS states FROM orders GROUP BY o_custkey")
def op_object_aggregate(spark, sf_dir):
    od = spark.read.parquet(f"{sf_dir}/orders.parquet")
    return od.groupBy("o_custkey").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("o_orderkey", "o_orderstatus"))), lambda x: x["o_orderstatus"]), "").alias("states"))


