"""Data source, SQL functions, table functions, streams, and measures."""

import json

from pyspark.sql import functions as F

from planpress import catalogue as C
from planpress import measures
from planpress.functions import udfs
from planpress.plans import families
from planpress.plans.execute import execute, write_compressed
from planpress.session import scratch
from planpress.sources import pagesource


def test_data_source(spark, tiny):
    df, workload, facts = C.prepared(spark, tiny, "x21_bounded")
    path = scratch(spark, "source")
    write_compressed(execute(families.plan_supplier_fine(facts, column_lz=True), df, workload.order, partitions=2), path)
    pagesource.register(spark)
    back = spark.read.format("planpress").load(path)
    assert back.schema.names == df.columns
    assert back.exceptAll(df).isEmpty() and df.exceptAll(back).isEmpty()


def test_sql_functions(spark, tiny):
    udfs.register(spark)
    spark.read.parquet(f"{tiny}/benchmark.parquet").select(F.encode("text", "UTF-8").alias("b"), "text").createOrReplaceTempView("bench_texts")
    row = spark.sql(
        "SELECT bool_and(pp_unlz77(pp_lz77(b)) = b) AS a, bool_and(pp_unlz78(pp_lz78(b)) = b) AS c,"
        " bool_and(pp_unpack(pp_pack(array(1L, 5L, 7L), 3), 3, 3) = array(1L, 5L, 7L)) AS d, bool_and(pp_entropy(b) < 8) AS e FROM bench_texts"
    ).first()
    assert row.a and row.c and row.d and row.e
    coded = spark.table("bench_texts").withColumn("t", udfs.char_table(F.col("text")))
    packed = coded.select("b", "t", udfs.pp_huffman("b", "t").alias("h"), udfs.pp_arith("b", "t").alias("a"))
    back = packed.select("b", udfs.pp_unhuffman("h", "t").alias("h"), udfs.pp_unarith("a", "t").alias("a")).collect()
    assert back and all(r.b == r.h == r.a for r in back)
    assert spark.sql("SELECT pp_width(0, 24) AS a, pp_width(5, 5) AS b, hex(pp_nibble('1-2')) AS c").first() == (5, 0, "1A2F")


def test_table_functions(spark):
    import numpy as np

    from planpress.operators import methods as M

    udfs.register(spark)
    packed = M.pack_codes(np.array([3, 0, 9], dtype=np.int64))
    spark.createDataFrame([(packed,)], "p binary").createOrReplaceTempView("packed")
    assert [r.code for r in spark.sql("SELECT code FROM packed, LATERAL pp_codes(p) ORDER BY position").collect()] == [3, 0, 9]
    facts = json.dumps({"rows": 1000, "columns": {"a": {"low": 0, "high": 9}}})
    plans = {r.plan for r in spark.sql(f"SELECT * FROM pp_plans('{facts}')").collect()}
    assert plans == {"T", "offset[a](T)", "lz77[a](T)", "lz77[a](offset[a](T))"}


def test_throughput_and_ratio(spark, tiny):
    got = measures.throughput(spark, tiny, "w12", "FINE")
    assert got["ratio"] > 3 and got["enc_mb_s"] > 0 and got["dec_mb_s"] > 0
    assert 0 < measures.summarize([got])["normalized_time"] < 1


def test_grouping_is_what_helps_fine_plans(spark, small):
    found = measures.ratios(spark, small, "w10")
    assert found["FINE"] > found["FINE_NOGROUP"] and found["FINE_COLUMN_LZ"] > found["WHOLE_LZ"]


def test_stream_restarts_where_it_stopped(spark, tiny):
    from planpress.streaming import frames

    check, out = scratch(spark, "check"), scratch(spark, "out")

    def run():
        stream = frames.deduplicated(frames.read_events(spark, tiny)).select("event_id")
        stream.writeStream.format("parquet").option("path", out).option("checkpointLocation", check).trigger(availableNow=True).start().awaitTermination()
        return spark.read.parquet(out).count()

    assert run() == run() == spark.read.parquet(f"{tiny}/events.parquet").count()


def test_frozen_plan_survives_its_text(spark, tiny):
    from planpress.streaming.frames import FrozenPlan

    sample = spark.read.parquet(f"{tiny}/events.parquet").select("event_id", "event_type", "value")
    frozen = FrozenPlan.fit(sample)
    assert FrozenPlan.from_json(frozen.to_json()) == frozen


def test_complete_results_come_from_files(spark, tiny):
    """Several batches, each of which replaces the result; the driver holds none of it."""
    from planpress.streaming import frames

    kept = "spark.sql.streaming.stateStore.providerClass"
    before = spark.conf.get(kept)
    out = frames.run_to_end(frames.sessions(frames.arrivals(spark, tiny)), "sessions_in_files", "complete")
    assert out.inputFiles() and spark.conf.get(kept) == before
    want = C.QUERIES["st_session"](spark, tiny)
    assert out.count() == want.count() and out.exceptAll(want).isEmpty()


def test_comparisons_measure_for_themselves(spark, tiny, monkeypatch):
    """A comparison doesn't go by what another query of the session measured."""
    seen = []

    def measured(spark, sf_dir, name):
        seen.append(name)
        return [measures.Run(name, f, 1000, 100, 0.001, 0.001) for f in families.FAMILIES]

    monkeypatch.setattr(measures, "_runs_of", measured)
    folder = f"{tiny}/."
    for name in ("cmp_ratio_per_workload", "cmp_overall_performance", "cmp_rate_sweep"):
        C.QUERIES[name](spark, folder)
    assert len(seen) == 3 * 17
