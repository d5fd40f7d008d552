"""The registered queries and, where SQL can say it, the same for another engine."""

from __future__ import annotations

import re
import time
from collections.abc import Callable
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from planpress import measures
from planpress.functions import exprs as E
from planpress.plans import access, cost, families, knowledge, optimize
from planpress.plans.execute import PAGE_ROWS, block_schema, decompress, execute, fetch
from planpress.plans.plan import CompressionPlan, Operator
from planpress.session import stage
from planpress.sources import workloads as W
from planpress.streaming import frames

O = Operator.of  # noqa: E741
QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLE: dict[str, str] = {}


def query(sql: str | None = None, name: str | None = None):
    """Registers a query and its SQL."""

    def add(f):
        QUERIES[name or f.__name__] = f
        if sql:
            ORACLE[name or f.__name__] = sql
        return f

    return add


# --- workloads and round trips ---------------------------------------------------------------------------------------

X = "x21_bounded"


def fd_facts(workload: W.Workload) -> tuple[knowledge.FD, ...]:
    return (knowledge.FD(*workload.fd),) if workload.fd else ()


def facts_of(df: DataFrame, workload: W.Workload) -> knowledge.Facts:
    pairs = (knowledge.PairFact("l_shipdate", "o_orderdate", 3),) if workload.name == X else ()
    return knowledge.facts_from_data(df, workload.order, fd_facts(workload), pairs)


def prepared(spark: SparkSession, sf_dir: str, name: str) -> tuple[DataFrame, W.Workload, knowledge.Facts]:
    """A workload's result, written once, with its facts."""
    workload = W.WORKLOADS[name]
    df = stage(W.result(spark, sf_dir, name), name)
    return df, workload, facts_of(df, workload)


def compressed(spark: SparkSession, sf_dir: str, name: str, family: str) -> families.Compressed:
    """A family's pages of a workload; only plans that use facts pay for a written result and its statistics."""
    if family in families.PLAIN:
        workload = W.WORKLOADS[name]
        return families.build(family, W.result(spark, sf_dir, name), None, workload, workload.order)
    df, workload, facts = prepared(spark, sf_dir, name)
    return families.build(family, df, facts, workload, workload.order)


for _name, _workload in W.WORKLOADS.items():
    QUERIES[_name] = lambda spark, sf_dir, n=_name: W.result(spark, sf_dir, n)
    ORACLE[_name] = _workload.sql
    if _name == "x21_literal":
        continue
    for _family in families.FAMILIES:
        _key = f"rt_{_family.lower()}_{_name.removesuffix('_bounded')}"
        QUERIES[_key] = lambda spark, sf_dir, n=_name, f=_family: compressed(spark, sf_dir, n, f).rows()
        ORACLE[_key] = _workload.sql


_STATISTICS: dict[tuple[str, str, str], tuple[dict[str, knowledge.ColumnFacts], int]] = {}


def statistics(spark: SparkSession, sf_dir: str, part: str, wanted: set[str]) -> tuple[dict[str, knowledge.ColumnFacts], int]:
    """Statistics of some columns of a base table, gathered once, as ANALYZE TABLE FOR COLUMNS would."""
    key = (spark.sparkContext.applicationId, sf_dir, part)
    known, rows = _STATISTICS.get(key, ({}, 0))
    table = W.run_sql(spark, sf_dir, W.PARTS.get(part, f"SELECT * FROM {part}"))
    if new := [c for c in table.columns if c in wanted and c not in known]:
        facts = knowledge.facts_from_data(table.select(*new))
        known, rows = known | facts.columns, facts.rows
        _STATISTICS[key] = known, rows
    return known, rows


def known_before(spark: SparkSession, sf_dir: str, name: str) -> tuple[DataFrame, knowledge.Facts, W.Workload]:
    """A workload's rows, not yet run, with what its text, the tables' statistics and their keys tell, its order too."""
    workload = W.WORKLOADS[name]
    df = W.result(spark, sf_dir, name)
    wanted, tables, rows = {base for _, base in knowledge.lineage(df).values()}, {}, 0
    for part in (*W.PARTS, "part", "nation", "region"):
        if re.search(rf"\b{part}\b", workload.body):
            columns, n = statistics(spark, sf_dir, part, wanted)
            tables, rows = tables | columns, max(rows, n)
    facts = knowledge.facts_from_query(df.orderBy(*workload.order), tables, W.KEYS, rows)
    leading = [f for f in facts.fds if f.lhs == facts.order[0] and f.origin == "keys"]
    fd = (leading[0].lhs, leading[0].rhs) if leading else None
    return df, facts, W.Workload(name, workload.body, facts.order, fd, () if fd else facts.order)


def _query_facts(name: str, column_lz: bool):
    def run(spark, sf_dir):
        df, facts, known = known_before(spark, sf_dir, name)
        return decompress(execute(families.plan_fine(df, facts, known, column_lz=column_lz), df, facts.order))

    return run


for _name in ("x21_bounded", *W.SEVENTEEN):
    query(W.WORKLOADS[_name].sql, f"rt_query_facts_{_name.removesuffix('_bounded')}")(_query_facts(_name, False))


@query("SELECT 'l_shipdate' AS paired, 's_suppkey' AS leads, 2 AS dependents, 's_suppkey,o_orderdate' AS delivered, true AS shipdate_by_calendar")
def know_before_execution(spark, sf_dir):
    """What a query's text and the tables tell of the supplier result, and the method that follows for a date."""
    df, facts, known = known_before(spark, sf_dir, X)
    methods = [op.method for op in families.value_operators(facts, "l_shipdate")]
    row = (facts.pairs[0].column, known.fd[0], len(known.fd[1]), ",".join(facts.order), methods == ["calendar"])
    return spark.createDataFrame([row], "paired string, leads string, dependents int, delivered string, shipdate_by_calendar boolean")


def _supplier(letter: str):
    def run(spark, sf_dir):
        df, workload, facts = prepared(spark, sf_dir, X)
        return families.build_supplier(letter, df, facts, workload.order).rows()

    return run


for _letter in families.SUPPLIER_PLANS:
    query(W.WORKLOADS[X].sql, f"rt_supplier_{_letter}")(_supplier(_letter))


@query(W.WORKLOADS[X].sql)
def rt_parallel_serial_equal(spark, sf_dir):
    """Rows from the serial mode, after both modes gave the same bytes."""
    df, workload, facts = prepared(spark, sf_dir, X)
    plan = families.plan_supplier_fine(facts, column_lz=True)
    serial = execute(plan, df, workload.order, mode="serial", partitions=1)
    both = execute(plan, df, workload.order, partitions=1)
    if not serial.pages.exceptAll(both.pages).isEmpty():
        raise AssertionError("serial and pipelined pages differ")
    return decompress(serial)


@query(W.WORKLOADS[X].sql)
def rt_heuristic(spark, sf_dir):
    """The flagship: what the query tells, the heuristic plan for a slow network, pages, and back."""
    return flagship(spark, sf_dir).rows()


def flagship(spark: SparkSession, sf_dir: str) -> families.Compressed:
    df, facts, _ = known_before(spark, sf_dir, X)
    problem = optimize.Problem(facts, block_schema(df.schema), cost.ClientProfile(), cost.Network(), cost.Weights.network())
    table = execute(optimize.optimize_heuristic(problem).plan, df, facts.order)
    return families.Compressed(table, lambda: decompress(table), df)


# --- single methods --------------------------------------------------------------------------------------------------

_LI = "SELECT * FROM (" + W.PARTS["li"] + ") t"
_METHODS: dict[str, tuple[str, Callable[[DataFrame], list[Operator]], tuple[str, ...]]] = {
    "offset": ("SELECT l_orderkey, l_shipdate FROM li", lambda d: [O("offset", "l_orderkey", base=0), O("offset", "l_shipdate", base=9000, width=11)], ("l_orderkey",)),
    "delta_rows": ("SELECT event_id, ts FROM events", lambda d: [O("delta_rows", "event_id"), O("delta_rows", "ts")], ("event_id",)),
    "delta_cols": ("SELECT l_orderkey, l_shipdate, o_orderdate FROM li, od WHERE l_orderkey = o_orderkey", lambda d: [O("delta_cols", "l_shipdate", ref="o_orderdate")], ("l_orderkey",)),
    "calendar": ("SELECT l_orderkey, l_shipdate, o_orderdate FROM li, od WHERE l_orderkey = o_orderkey", lambda d: [O("calendar", "l_shipdate", ref="o_orderdate", months=3)], ("l_orderkey",)),
    "suppress_zeros": ("SELECT l_orderkey, l_extendedprice FROM li", lambda d: [O("suppress_zeros", "l_orderkey"), O("suppress_zeros", "l_extendedprice")], ("l_orderkey",)),
    "suppress_spaces": ("SELECT o_orderkey, LPAD(RPAD(o_orderpriority, 18, ' '), 20, ' ') AS padded FROM orders", lambda d: [O("suppress_spaces", "padded")], ("o_orderkey",)),
    "dictionary": ("SELECT o_orderkey, o_orderpriority, o_orderstatus FROM orders", lambda d: [O("dictionary", "o_orderpriority", values=("1-URGENT", "2-HIGH", "3-MEDIUM"))], ("o_orderkey",)),
    "nibble": ("SELECT s_suppkey, s_phone FROM su", lambda d: [O("nibble", "s_phone", alphabet="0123456789-")], ("s_suppkey",)),
    "char_code": ("SELECT s_suppkey, s_phone FROM su", lambda d: [O("char_code", "s_phone", alphabet="0123456789-")], ("s_suppkey",)),
    "affix_int": ("SELECT c_custkey, c_name FROM cu", lambda d: [O("affix_int", "c_name", prefix="Customer#", digits=9)], ("c_custkey",)),
    "lz77_pure": ("SELECT page_id, html FROM pages", lambda d: [O("lz77", "html", backend="tokens")], ("page_id",)),
    "lz77_deflate": ("SELECT page_id, html FROM pages", lambda d: [O("lz77", "html")], ("page_id",)),
    "lz77_fixed": ("SELECT page_id, html FROM pages", lambda d: [O("lz77", "html", backend="fixed", level=1)], ("page_id",)),
    "lz78": ("SELECT page_id, html FROM pages", lambda d: [O("lz78", "html")], ("page_id",)),
    "huffman": ("SELECT s_suppkey, s_phone FROM su", lambda d: [O("huffman", "s_phone", frequencies=tuple(sorted(knowledge.char_distribution(d, "s_phone").items())))], ("s_suppkey",)),
    "huffman_page": ("SELECT conv_id, turn, text FROM conversations", lambda d: [O("huffman_page", "text", frequencies=tuple(sorted(knowledge.char_distribution(d, "text", 0.5).items())))], ("conv_id", "turn")),
    "arithmetic": ("SELECT s_suppkey, s_phone FROM su", lambda d: [O("arithmetic", "s_phone", frequencies=tuple(sorted(knowledge.char_distribution(d, "s_phone").items())))], ("s_suppkey",)),
    "arithmetic_page": ("SELECT item_id, text FROM benchmark", lambda d: [O("arithmetic_page", "text", frequencies=tuple(sorted(knowledge.char_distribution(d, "text").items())))], ("item_id",)),
    "sorted_normalize": (W.WORKLOADS["w03"].body, lambda d: [O("sorted_normalize", "o_orderkey", "o_orderdate", "o_orderpriority", keys=("o_orderkey",))], ("o_orderkey",)),
    "group_runs": (W.WORKLOADS["w14"].body, lambda d: [O("group", "p_type")], ("p_type",)),
    "group_nested": (W.WORKLOADS["w07"].body, lambda d: [O("group", "supp_nation"), O("group", "cust_nation", keys=("supp_nation", "cust_nation")), O("group", "l_year", keys=("supp_nation", "cust_nation", "l_year"))], ("supp_nation", "cust_nation", "l_year")),
    "group_equal": ("SELECT l_orderkey, l_quantity, l_returnflag FROM li", lambda d: [O("group_equal", "l_quantity"), O("group_equal", "l_returnflag")], ("l_orderkey",)),
    "identity": (W.WORKLOADS["w12"].body, lambda d: [O("identity", "l_linestatus")], ("l_linestatus",)),
}


def _with_parts(body: str) -> str:
    return W.Workload("", body, ()).sql


def _round_trip(body: str, ops, order):
    def run(spark, sf_dir):
        df = W.run_sql(spark, sf_dir, _with_parts(body))
        return decompress(execute(CompressionPlan(tuple(ops(df))), df, order))

    return run


for _m, (_body, _ops, _order) in _METHODS.items():
    query(_with_parts(_body), f"rt_{_m}")(_round_trip(_body, _ops, _order))


def _join_back(spark, sf_dir):
    df = W.result(spark, sf_dir, "w10")
    ab, ac = E.normalize(df, "c_custkey", ["c_name", "c_acctbal", "n_name"])
    return E.denormalize(ab, ac, "c_custkey", df.columns)


query(W.WORKLOADS["w10"].sql, "rt_normalize")(_join_back)


def _stress_trip(name: str):
    def run(spark, sf_dir):
        df, order = W.stress(spark, sf_dir, name)
        return decompress(execute(CompressionPlan(tuple(O("lz77", c) for c in df.columns)), df, order))

    return run


def _stress_family(name: str, family: str):
    def run(spark, sf_dir):
        df, order = W.stress(spark, sf_dir, name)
        return families.build(family, df, None, None, order).rows()

    return run


_STRESS_SQL = {
    "wdoc": "SELECT d.lang AS lang, d.source AS source, d.doc_id AS doc_id, d.n_chars AS n_chars, d.text AS text, quality, toxic FROM documents d LEFT JOIN labels ON d.doc_id = labels.doc_id",
    "wevt": "SELECT user_id, ts, event_type, value, props FROM events",
    "wpage": "SELECT page_id, url, html FROM pages",
    "wconv": "SELECT conv_id, turn, role, text FROM conversations",
    "wemb": "SELECT vec_id, embedding, label FROM embeddings",
}
for _s, _text in _STRESS_SQL.items():
    query(_text, f"rt_{_s}")(_stress_trip(_s))
    for _family in ("WHOLE_LZ", "COLUMN_LZ", "PAGE_LZ"):
        query(_text, f"rt_{_family.lower()}_{_s}")(_stress_family(_s, _family))


# --- encoded values --------------------------------------------------------------------------------------------------


def _sql(body: str):
    return lambda spark, sf_dir: W.run_sql(spark, sf_dir, _with_parts(body))


@query("SELECT l_orderkey, l_linenumber, l_partkey - 0 AS code, CAST(l_quantity * 100 AS BIGINT) - 100 AS qty_code FROM lineitem")
def enc_offset(spark, sf_dir):
    li = spark.read.parquet(f"{sf_dir}/lineitem.parquet")
    return li.select("l_orderkey", "l_linenumber", E.offset(F.col("l_partkey"), 0).alias("code"), E.offset((F.col("l_quantity") * 100).cast("long"), 100).alias("qty_code"))


@query("SELECT l_orderkey, CASE WHEN l_partkey BETWEEN 100 AND 1123 THEN l_partkey - 100 ELSE 0 END AS code, CASE WHEN l_partkey BETWEEN 100 AND 1123 THEN NULL ELSE l_partkey END AS patch FROM lineitem")
def enc_offset_patched(spark, sf_dir):
    li = spark.read.parquet(f"{sf_dir}/lineitem.parquet")
    code, patch = E.offset_patched(F.col("l_partkey"), 100, 10)
    return li.select("l_orderkey", code.alias("code"), patch.alias("patch"))


@query("SELECT event_id, epoch_us(ts) - COALESCE(LAG(epoch_us(ts)) OVER (PARTITION BY event_id // 512 ORDER BY event_id), 0) AS delta FROM events")
def enc_delta_rows(spark, sf_dir):
    ev = spark.read.parquet(f"{sf_dir}/events.parquet")
    us = ev.select("event_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("us"), F.expr("event_id div 512").alias("page"))
    return us.select("event_id", E.delta_rows("us", "page", "event_id").alias("delta"))


@query("SELECT event_id, epoch_us(ts) AS us FROM events")
def enc_delta_rows_back(spark, sf_dir):
    ev = spark.read.parquet(f"{sf_dir}/events.parquet")
    us = ev.select("event_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("us"), F.expr("event_id div 512").alias("page"))
    deltas = us.select("event_id", "page", E.delta_rows("us", "page", "event_id").alias("delta"))
    return deltas.select("event_id", E.delta_rows_back("delta", "page", "event_id").alias("us"))


_DATES = "SELECT l_orderkey, l_shipdate, o_orderdate FROM li, od WHERE l_orderkey = o_orderkey"


@query(_with_parts("SELECT l_orderkey, CAST(l_shipdate - o_orderdate AS INT) AS delta FROM li, od WHERE l_orderkey = o_orderkey"))
def enc_delta_cols(spark, sf_dir):
    df = W.run_sql(spark, sf_dir, _with_parts(_DATES))
    return df.select("l_orderkey", E.delta_days(F.col("l_shipdate"), F.col("o_orderdate")).alias("delta"))


_CALENDAR = (
    "SELECT l_orderkey, o_orderdate, CAST(((YEAR(l_shipdate) * 12 + MONTH(l_shipdate)) - (YEAR(o_orderdate) * 12 + MONTH(o_orderdate))) * 32"
    " + DAY(l_shipdate) - 1 AS INT) AS code FROM li, od WHERE l_orderkey = o_orderkey AND l_shipdate >= o_orderdate"
    " AND l_shipdate < o_orderdate + INTERVAL 3 MONTH"
)


@query(_with_parts(_CALENDAR))
def enc_calendar(spark, sf_dir):
    df = W.run_sql(spark, sf_dir, _with_parts(_DATES)).where("l_shipdate >= o_orderdate AND l_shipdate < add_months(o_orderdate, 3)")
    return df.select("l_orderkey", "o_orderdate", E.calendar(F.col("l_shipdate"), F.col("o_orderdate")).cast("int").alias("code"))


@query("SELECT o_orderkey, CASE WHEN o_orderkey = 0 THEN '' ELSE CASE WHEN LENGTH(TO_HEX(o_orderkey)) % 2 = 1 THEN '0' ELSE '' END || UPPER(TO_HEX(o_orderkey)) END AS code FROM orders")
def enc_suppress_zeros(spark, sf_dir):
    od = spark.read.parquet(f"{sf_dir}/orders.parquet")
    return od.select("o_orderkey", F.hex(E.suppress_zeros(F.col("o_orderkey"))).alias("code"))


@query("SELECT o_orderkey, CAST(o_orderkey % 4 AS INT) AS lead, o_orderpriority AS core, CAST(18 - LENGTH(o_orderpriority) AS INT) AS trail FROM orders")
def enc_suppress_spaces(spark, sf_dir):
    od = W.run_sql(spark, sf_dir, "SELECT o_orderkey, repeat(' ', cast(o_orderkey % 4 AS int)) || rpad(o_orderpriority, 18, ' ') AS t FROM orders")
    lead, core, trail = E.suppress_spaces(F.col("t"))
    return od.select("o_orderkey", lead.alias("lead"), core.alias("core"), trail.alias("trail"))


@query("SELECT n_nationkey, n_name, CAST(DENSE_RANK() OVER (ORDER BY n_name) - 1 AS INT) AS code FROM nation")
def enc_dictionary(spark, sf_dir):
    nation = spark.read.parquet(f"{sf_dir}/nation.parquet")
    values = list(knowledge.distinct_values(nation, ["n_name"])["n_name"])
    return nation.select("n_nationkey", "n_name", E.dictionary(F.col("n_name"), values).alias("code"))


@query("SELECT c_name AS value, CAST(ROW_NUMBER() OVER (ORDER BY c_name) - 1 AS BIGINT) AS code FROM (SELECT DISTINCT c_name FROM customer) t")
def enc_dictionary_large(spark, sf_dir):
    return E.dictionary_table(spark.read.parquet(f"{sf_dir}/customer.parquet"), "c_name").select("value", F.col("code").cast("long"))


@query("WITH su AS (" + W.PARTS["su"] + ") SELECT s_suppkey, UPPER(TRANSLATE(s_phone, '-', 'a') || 'f') AS code FROM su")
def enc_nibble_phone(spark, sf_dir):
    su = W.run_sql(spark, sf_dir, _with_parts("SELECT s_suppkey, s_phone FROM su"))
    return su.select("s_suppkey", F.hex(E.nibble(F.col("s_phone"), "0123456789-")).alias("code"))


_REVENUE = "SELECT s_suppkey, o_orderdate, l_shipdate, TRANSLATE(CAST(revenue AS STRING), '.', 'A') AS t FROM (" + W.WORKLOADS[X].body + ") y"


@query(_with_parts("SELECT s_suppkey, o_orderdate, l_shipdate, CASE WHEN LENGTH(t) % 2 = 1 THEN t || 'F' ELSE t END AS code FROM (" + _REVENUE + ") z"))
def enc_nibble_revenue(spark, sf_dir):
    df = W.result(spark, sf_dir, X)
    return df.select("s_suppkey", "o_orderdate", "l_shipdate", F.hex(E.nibble(F.col("revenue").cast("string"), "0123456789.")).alias("code"))


_BITS = "".join("REPLACE(" for _ in "0123456789-") + "s_phone" + "".join(f", '{c}', '{chr(97 + k)}')" for k, c in enumerate("0123456789-"))
_BITS = "".join("REPLACE(" for _ in range(11)) + _BITS + "".join(f", '{chr(97 + k)}', '{format(k + 1, '04b')}')" for k in range(11))


@query("WITH su AS (" + W.PARTS["su"] + f") SELECT s_suppkey, {_BITS} AS code FROM su")
def enc_char_code(spark, sf_dir):
    su = W.run_sql(spark, sf_dir, _with_parts("SELECT s_suppkey, s_phone FROM su"))
    return su.select("s_suppkey", E.char_code(F.col("s_phone"), "0123456789-").alias("code"))


@query("SELECT c_custkey, CAST(SUBSTR(c_name, 10) AS BIGINT) AS code FROM customer")
def enc_affix_int(spark, sf_dir):
    cu = spark.read.parquet(f"{sf_dir}/customer.parquet")
    return cu.select("c_custkey", E.affix_int(F.col("c_name"), "Customer#").alias("code"))


# --- structure -------------------------------------------------------------------------------------------------------

_W10 = W.WORKLOADS["w10"].sql
_W03 = "SELECT o_orderkey, o_orderdate, o_orderpriority, l_extendedprice, l_discount, ROW_NUMBER() OVER (ORDER BY o_orderkey, o_orderdate, o_orderpriority, l_extendedprice, l_discount) - 1 AS row_no FROM (" + W.WORKLOADS["w03"].body + ") y"


@query(_with_parts("SELECT DISTINCT c_custkey, c_name, c_acctbal, n_name FROM (" + W.WORKLOADS["w10"].body + ") y"))
def norm_ab(spark, sf_dir):
    return E.normalize(W.result(spark, sf_dir, "w10"), "c_custkey", ["c_name", "c_acctbal", "n_name"])[0]


@query(_with_parts("SELECT c_custkey, l_extendedprice, l_discount FROM (" + W.WORKLOADS["w10"].body + ") y"))
def norm_ac(spark, sf_dir):
    return E.normalize(W.result(spark, sf_dir, "w10"), "c_custkey", ["c_name", "c_acctbal", "n_name"])[1]


@query("SELECT 101000 AS a_naive, 1000 AS b_naive, 1000 AS a_sorted, 1000 AS b_sorted, 100000 AS bitmap_bits")
def norm_counts(spark, sf_dir):
    """How often key and dependent values are stored, plainly normalised and sorted, in one page."""
    df = W.foreign_key_join(spark)
    ab, ac = E.normalize(df, "a", ["b"])
    starts = df.withColumn("page", F.lit(0)).withColumn("s", E.run_starts(["a"], "page", "c"))
    kept = starts.agg(F.sum("s").alias("k"), F.count(F.lit(1)).alias("n"))
    naive = ab.agg(F.count(F.lit(1)).alias("d")).crossJoin(ac.agg(F.count(F.lit(1)).alias("m")))
    return naive.crossJoin(kept).select(
        (F.col("d") + F.col("m")).cast("int").alias("a_naive"),
        F.col("d").cast("int").alias("b_naive"),
        F.col("k").cast("int").alias("a_sorted"),
        F.col("k").cast("int").alias("b_sorted"),
        F.col("n").cast("int").alias("bitmap_bits"),
    )


def _numbered(spark, sf_dir, name: str) -> DataFrame:
    """A small result with row numbers in its order."""
    return W.run_sql(spark, sf_dir, _with_parts(name))


@query(_with_parts("SELECT row_no, o_orderkey, CAST(CASE WHEN row_no % 4096 = 0 OR o_orderkey <> LAG(o_orderkey) OVER (ORDER BY row_no) THEN 1 ELSE 0 END AS INT) AS starts FROM (" + _W03 + ") z"))
def sorted_norm_starts(spark, sf_dir):
    """First rows of runs, from the page codec's bitmaps, under row numbers that the part directory gives."""
    df = W.result(spark, sf_dir, "w03")
    plan = CompressionPlan.of(O("sorted_normalize", "o_orderkey", "o_orderdate", "o_orderpriority", keys=("o_orderkey",)))
    # A page's first row always starts a run, so the pages of one task are those that SQL knows.
    table = execute(plan, df, W.WORKLOADS["w03"].order, partitions=1)
    table = replace(table, pages=stage(table.pages, "starts"))
    starts = access.row_numbers(table, access.starts_of(table), "slot").select("row_no", "page_id", "slot", "starts")
    keys = fetch(table, starts.select("page_id", "slot"), ["o_orderkey"])
    return starts.join(keys, ["page_id", "slot"]).select("row_no", "o_orderkey", "starts")


_W14 = "SELECT p_type, COUNT(*) AS run_rows FROM (" + W.WORKLOADS["w14"].body + ") y GROUP BY p_type"


@query(_with_parts(_W14))
def group_runs_directory(spark, sf_dir):
    """Values and lengths of the runs of an ordered column, read from the pages' bitmaps."""
    table = execute(CompressionPlan.of(O("group", "p_type")), W.result(spark, sf_dir, "w14"), ("p_type",))
    return access.run_directory(table, "p_type").groupBy(F.col("value").alias("p_type")).agg(F.sum("run_rows").alias("run_rows"))


@query("SELECT event_type AS class_value, COUNT(*) AS members, MIN(event_id) AS first_row, MAX(event_id) AS last_row FROM events GROUP BY event_type")
def group_equal_directory(spark, sf_dir):
    """Value classes in any order, read from the pages; events are numbered from zero in their order."""
    ev = spark.read.parquet(f"{sf_dir}/events.parquet").select("event_id", "event_type")
    table = execute(CompressionPlan.of(O("group_equal", "event_type")), ev, ("event_id",))
    table = replace(table, pages=stage(table.pages, "classes"))
    found = access.class_directory(table, "event_type")
    first = access.row_numbers(table, found, "first_slot").withColumnRenamed("row_no", "first_row")
    both = access.row_numbers(table, first, "last_slot").withColumnRenamed("row_no", "last_row")
    return both.groupBy(F.col("value").alias("class_value")).agg(F.sum("members").alias("members"), F.min("first_row").alias("first_row"), F.max("last_row").alias("last_row"))


@query(
    "SELECT * FROM (VALUES ('customer', 'C1', 1, 2), ('customer', 'C2', 3, 4), ('order_no', '0', 1, 1), ('order_no', '90', 2, 2),"
    " ('order_no', '999', 3, 3), ('order_no', '102', 4, 4)) t(col_set, value, first_row, last_row)"
)
def toy_blocks(spark, sf_dir):
    """Blocks of the toy table: two groups of customers, four offsets."""
    df = W.toy(spark).withColumn("page", F.lit(0)).withColumn("start", E.run_starts(["customer"], "page", "row_no"))
    run = Window.partitionBy("page").orderBy("row_no").rowsBetween(Window.unboundedPreceding, 0)
    runs = df.withColumn("run", F.sum("start").over(run)).groupBy("run", F.col("customer").alias("value"))
    groups = runs.agg((F.min("row_no") + 1).alias("first_row"), (F.max("row_no") + 1).alias("last_row")).select(F.lit("customer").alias("col_set"), "value", "first_row", "last_row")
    place = F.col("row_no") + 1
    codes = df.select(F.lit("order_no").alias("col_set"), E.offset(F.col("order_no"), 1000000).cast("string").alias("value"), place.alias("first_row"), place.alias("last_row"))
    return groups.unionByName(codes)


@query("SELECT * FROM (VALUES ('customer', 'string', 'RUN', 'group'), ('order_no', 'code', 'VALUE', 'offset')) t(column_name, block_type, granularity, methods)")
def toy_schema(spark, sf_dir):
    schema = block_schema(W.toy(spark).drop("row_no").schema)
    done = CompressionPlan.of(O("group", "customer"), O("offset", "order_no", base=1000000)).check(schema)
    return spark.createDataFrame([(c, t, g, ",".join(m)) for c, (t, g, m) in done.state], "column_name string, block_type string, granularity string, methods string")


# --- sizes -----------------------------------------------------------------------------------------------------------

_W12_TEXT = "LENGTH(l_linestatus) + LENGTH(o_orderpriority) + LENGTH(CAST(l_shipdate AS STRING))"


@query(_with_parts(f"SELECT CAST(SUM({_W12_TEXT}) AS BIGINT) AS raw_bytes FROM (" + W.WORKLOADS["w12"].body + ") y"))
def size_raw_text(spark, sf_dir):
    return knowledge.raw_bytes(W.result(spark, sf_dir, "w12"), "text")


@query(_with_parts("SELECT CAST(SUM(LENGTH(l_linestatus) + LENGTH(o_orderpriority) + 4) AS BIGINT) AS raw_bytes FROM (" + W.WORKLOADS["w12"].body + ") y"))
def size_raw_binary(spark, sf_dir):
    return knowledge.raw_bytes(W.result(spark, sf_dir, "w12"), "binary")


@query("SELECT CAST(LENGTH(BIN(MAX(l_orderkey) - MIN(l_orderkey))) AS INT) AS width, CAST(COUNT(*) * LENGTH(BIN(MAX(l_orderkey) - MIN(l_orderkey))) AS BIGINT) AS total_bits FROM lineitem")
def size_offset_bits(spark, sf_dir):
    """Bits of the offset that facts lead to."""
    li = spark.read.parquet(f"{sf_dir}/lineitem.parquet").select("l_orderkey")
    facts = knowledge.facts_from_data(li)
    (op,) = [op for op in optimize.candidates(facts, "l_orderkey") if op.method == "offset"]
    width = op.get("width")
    return spark.createDataFrame([(width, facts.rows * width)], "width int, total_bits long")


@query("SELECT CAST(LENGTH(BIN(COUNT(DISTINCT n_name) - 1)) AS INT) AS width, CAST(SUM(LENGTH(n_name)) AS BIGINT) AS table_bytes FROM nation")
def size_dictionary_bits(spark, sf_dir):
    n = spark.read.parquet(f"{sf_dir}/nation.parquet")
    got = n.agg(F.count_distinct("n_name").alias("d"), F.sum(F.length("n_name")).alias("table_bytes"))
    return got.select(E.bits(F.lit(0), F.col("d") - 1).alias("width"), F.col("table_bytes").cast("long"))


@query(_with_parts("SELECT COUNT(DISTINCT p_type) AS runs, CAST(SUM(LENGTH(p_type)) AS BIGINT) AS plain_bytes, CAST(COUNT(*) AS BIGINT) AS bitmap_bits FROM (" + W.WORKLOADS["w14"].body + ") y"))
def size_grouping(spark, sf_dir):
    """What grouping stores of a column, from the pages: a value for each run and a bit for each row."""
    table = execute(CompressionPlan.of(O("group", "p_type")), W.result(spark, sf_dir, "w14"), ("p_type",))
    runs = access.run_directory(table, "p_type")
    return runs.agg(F.count_distinct("value").alias("runs"), F.sum(F.length("value") * F.col("run_rows")).cast("long").alias("plain_bytes"), F.sum("run_rows").alias("bitmap_bits"))


@query(_with_parts("SELECT COUNT(DISTINCT c_custkey) AS kept, COUNT(*) AS bitmap_bits FROM (" + W.WORKLOADS["w10"].body + ") y"))
def size_sorted_norm(spark, sf_dir):
    """What sorted normalisation keeps of a key, from the pages."""
    plan = CompressionPlan.of(O("sorted_normalize", "c_custkey", "c_name", "c_acctbal", "n_name", keys=("c_custkey",)))
    runs = access.run_directory(execute(plan, W.result(spark, sf_dir, "w10"), ("c_custkey",)), "c_custkey")
    return runs.agg(F.count_distinct("value").alias("kept"), F.sum("run_rows").alias("bitmap_bits"))


@query(_with_parts("SELECT COUNT(DISTINCT c_custkey) + COUNT(*) AS keys_stored, COUNT(DISTINCT c_custkey) AS dependents_stored FROM (" + W.WORKLOADS["w10"].body + ") y"))
def size_naive_norm(spark, sf_dir):
    df = W.result(spark, sf_dir, "w10")
    ab, ac = E.normalize(df, "c_custkey", ["c_name", "c_acctbal", "n_name"])
    counts = ab.select(F.lit(1).alias("d"), F.lit(1).alias("k")).unionAll(ac.select(F.lit(0), F.lit(1)))
    return counts.agg(F.sum("k").alias("keys_stored"), F.sum("d").alias("dependents_stored"))


@query(_with_parts("SELECT CAST(SUM((LENGTH(s_phone) + 1) // 2) AS BIGINT) AS packed_bytes, CAST(SUM(LENGTH(s_phone)) AS BIGINT) AS plain_bytes FROM su"))
def size_nibble(spark, sf_dir):
    su = W.run_sql(spark, sf_dir, _with_parts("SELECT s_phone FROM su"))
    return su.agg(F.sum(F.octet_length(E.nibble(F.col("s_phone"), "0123456789-"))).cast("long").alias("packed_bytes"), F.sum(F.length("s_phone")).cast("long").alias("plain_bytes"))


@query("SELECT ROUND(-SUM(p * LN(p) / LN(2)), 6) AS bits FROM (SELECT COUNT(*) * 1.0 / SUM(COUNT(*)) OVER () AS p FROM (SELECT UNNEST(STRING_SPLIT(o_orderpriority, '')) AS c FROM orders) x GROUP BY c) y")
def entropy_bound(spark, sf_dir):
    od = spark.read.parquet(f"{sf_dir}/orders.parquet")
    chars = od.select(F.explode(F.split("o_orderpriority", "")).alias("c")).where("c <> ''").groupBy("c").count()
    total = chars.agg(F.sum("count").alias("total"))
    p = F.col("count") / F.col("total")
    return chars.join(F.broadcast(total)).agg(F.round(-F.sum(p * F.log2(p)), 6).alias("bits"))


# --- knowledge -------------------------------------------------------------------------------------------------------


@query(_with_parts("SELECT * FROM (SELECT 'l_extendedprice' AS column_name, CAST(MIN(l_extendedprice) * 100 AS BIGINT) AS low, CAST(MAX(l_extendedprice) * 100 AS BIGINT) AS high FROM li UNION ALL SELECT 'l_linenumber', CAST(MIN(l_linenumber) AS BIGINT), CAST(MAX(l_linenumber) AS BIGINT) FROM li) t"))
def know_ranges(spark, sf_dir):
    df = W.run_sql(spark, sf_dir, _with_parts("SELECT l_extendedprice, l_linenumber FROM li"))
    facts = knowledge.facts_from_data(df)
    return spark.createDataFrame([(c, x.low, x.high) for c, x in facts.columns.items()], "column_name string, low long, high long")


@query("SELECT * FROM (SELECT 'o_orderpriority' AS column_name, COUNT(DISTINCT o_orderpriority) AS n FROM orders UNION ALL SELECT 'o_orderstatus', COUNT(DISTINCT o_orderstatus) FROM orders) t")
def know_distinct(spark, sf_dir):
    facts = knowledge.facts_from_data(spark.read.parquet(f"{sf_dir}/orders.parquet").select("o_orderpriority", "o_orderstatus"))
    return spark.createDataFrame([(c, x.distinct) for c, x in facts.columns.items()], "column_name string, n long")


@query("SELECT CAST(ASCII(c) AS BIGINT) AS byte, COUNT(*) AS n FROM (SELECT UNNEST(STRING_SPLIT(o_orderpriority, '')) AS c FROM orders) x GROUP BY 1")
def know_char_hist(spark, sf_dir):
    found = knowledge.char_distribution(spark.read.parquet(f"{sf_dir}/orders.parquet"), "o_orderpriority")
    return spark.createDataFrame(sorted(found.items()), "byte long, n long")


@query("WITH su AS (" + W.PARTS["su"] + ") SELECT DISTINCT c AS letter FROM (SELECT UNNEST(STRING_SPLIT(s_phone, '')) AS c FROM su) x")
def know_alphabet(spark, sf_dir):
    su = W.run_sql(spark, sf_dir, _with_parts("SELECT s_phone FROM su"))
    return spark.createDataFrame([(chr(b),) for b in knowledge.char_distribution(su, "s_phone")], "letter string")


@query(_with_parts("SELECT CAST(MIN(l_shipdate - o_orderdate) AS INT) AS low, CAST(MAX(l_shipdate - o_orderdate) AS INT) AS high FROM (" + W.WORKLOADS[X].body + ") y"))
def know_pair_range(spark, sf_dir):
    days = F.datediff("l_shipdate", "o_orderdate")
    return W.result(spark, sf_dir, X).agg(F.min(days).alias("low"), F.max(days).alias("high"))


@query("SELECT 'l_shipdate' AS column_name, 'o_orderdate' AS ref, 3 AS months")
def know_pair_from_query(spark, sf_dir):
    """The predicate that bounds one date by another, read from the optimised plan; the rows keep to it."""
    df = W.run_sql(spark, sf_dir, _with_parts(_DATES + " AND l_shipdate < o_orderdate + INTERVAL 3 MONTH"))
    kept = [p for p in knowledge.pairs_from_query(df) if df.where(F.col(p.column) >= F.add_months(p.ref, p.months)).isEmpty()]
    return spark.createDataFrame([(p.column, p.ref, p.months) for p in kept], "column_name string, ref string, months int")


@query(
    "SELECT * FROM (VALUES ('l_linenumber', 2.0::DOUBLE, 5.0::DOUBLE), ('l_discount', 5.0::DOUBLE, 7.0::DOUBLE), ('l_year', 1997.0::DOUBLE, 1998.0::DOUBLE),"
    " ('l_shipdate', CAST(DATE '1997-01-01' - DATE '1970-01-01' AS DOUBLE), CAST(DATE '1998-12-31' - DATE '1970-01-01' AS DOUBLE))) t(column_name, low, high)"
)
def know_ranges_from_query(spark, sf_dir):
    """Bounds in block units: numbers, cents, days, and the years of those days; a choice of two bounds tells nothing."""
    body = (
        "SELECT l_linenumber, l_discount, l_shipdate, CAST(YEAR(l_shipdate) AS INT) AS l_year, l_tax FROM li WHERE l_linenumber >= 2 AND l_linenumber < 6"
        " AND l_discount BETWEEN 0.045 AND 0.075 AND l_shipdate >= DATE '1997-01-01' AND l_shipdate < DATE '1999-01-01' AND (l_tax > 0.05 OR l_quantity < 3)"
    )
    found = knowledge.ranges_from_query(W.run_sql(spark, sf_dir, _with_parts(body)))
    return spark.createDataFrame([(c, float(low), float(high)) for c, (low, high) in found.items()], "column_name string, low double, high double")


@query("SELECT * FROM (VALUES ('p_size', '3,9,14')) t(column_name, members)")
def know_values_from_query(spark, sf_dir):
    df = W.run_sql(spark, sf_dir, "SELECT p_partkey, p_size FROM part WHERE p_size IN (14, 3, 9)")
    return spark.createDataFrame([(c, ",".join(map(str, v))) for c, v in knowledge.values_from_query(df).items()], "column_name string, members string")


@query("SELECT * FROM (VALUES ('c_custkey', 'c_name,c_acctbal,n_name')) t(lhs, rhs)")
def know_fds_from_query(spark, sf_dir):
    """Dependencies of a result that no one declared: from keys and the joins of the plan; its rows bear them out."""
    df = W.result(spark, sf_dir, "w10")
    found = [f for f in knowledge.fds_from_query(df, W.KEYS) if knowledge.holds(df, f)]
    return spark.createDataFrame([(f.lhs, ",".join(f.rhs)) for f in found], "lhs string, rhs string")


@query(
    "SELECT 's_suppkey -> s_name' AS dependency, MAX(n) <= 1 AS holds FROM (SELECT COUNT(DISTINCT s_name) AS n FROM supplier GROUP BY s_suppkey) a"
    " UNION ALL SELECT 's_nationkey -> s_name', MAX(n) <= 1 FROM (SELECT COUNT(DISTINCT s_name) AS n FROM supplier GROUP BY s_nationkey) b"
)
def know_fd_check(spark, sf_dir):
    su = spark.read.parquet(f"{sf_dir}/supplier.parquet")
    checks = [knowledge.FD("s_suppkey", ("s_name",)), knowledge.FD("s_nationkey", ("s_name",))]
    return spark.createDataFrame([(f"{f.lhs} -> {f.rhs[0]}", knowledge.holds(su, f)) for f in checks], "dependency string, holds boolean")


@query("SELECT * FROM (VALUES ('s_suppkey', 'n_name'), ('s_suppkey', 's_phone')) t(lhs, rhs)")
def know_fds_of_keys(spark, sf_dir):
    """Dependencies of the supplier result: keys and join equalities, closed; its rows bear them out."""
    df = W.result(spark, sf_dir, X)
    equal = [("s_nationkey", "n_nationkey"), ("l_suppkey", "s_suppkey"), ("l_orderkey", "o_orderkey")]
    found = [f for f in knowledge.fds_of_keys(list(df.columns), W.KEYS, equal) if knowledge.holds(df, f)]
    return spark.createDataFrame([(f.lhs, c) for f in found for c in f.rhs], "lhs string, rhs string")


_RUNS = "COUNT(DISTINCT p_brand) AS r1, COUNT(DISTINCT p_brand || '|' || p_type) AS r2, COUNT(DISTINCT p_brand || '|' || p_type || '|' || CAST(p_size AS STRING)) AS r3"


@query(_with_parts(f"SELECT {_RUNS} FROM (" + W.WORKLOADS["w16"].body + ") y"))
def know_runs(spark, sf_dir):
    found = knowledge.run_counts(W.result(spark, sf_dir, "w16"), ["p_brand", "p_type", "p_size"])
    return spark.createDataFrame([tuple(found.values())], "r1 long, r2 long, r3 long")


@query("SELECT ROUND(AVG(LENGTH(c_name)), 6) AS avg_width FROM customer")
def know_avg_width(spark, sf_dir):
    facts = knowledge.facts_from_data(spark.read.parquet(f"{sf_dir}/customer.parquet").select("c_name"))
    return spark.createDataFrame([(round(facts.of("c_name").avg_bytes, 6),)], "avg_width double")


@query(None)
def know_sampled_patches(spark, sf_dir):
    """A plan on sampled facts stays lossless: what falls outside the estimates is patched."""
    df = stage(W.result(spark, sf_dir, "w11"), "w11")
    facts = knowledge.facts_from_data(df, fraction=0.05)
    ops = [op for c in df.columns for op in families.value_operators(facts, c)]
    return decompress(execute(CompressionPlan(tuple(ops)), df, ("ps_partkey",)))


ORACLE["know_sampled_patches"] = W.WORKLOADS["w11"].sql


# --- access ----------------------------------------------------------------------------------------------------------

_X_ROWS = "SELECT ROW_NUMBER() OVER (ORDER BY s_suppkey, o_orderdate, n_name, s_phone, l_shipdate, revenue) - 1 AS row_no, * FROM (" + W.WORKLOADS[X].body + ") y"
_PICK = "row_no IN (SELECT (i * 7919) % (SELECT COUNT(*) FROM z) FROM (SELECT UNNEST(RANGE(1000)) AS i) r)"


def _fine_table(spark, sf_dir, letter="a"):
    df, workload, facts = prepared(spark, sf_dir, X)
    return families.build_supplier(letter, df, facts, workload.order).table, df


def _picked(spark, n: int) -> DataFrame:
    return spark.range(1000).select((F.col("id") * 7919 % n).alias("row_no")).distinct()


@query(_with_parts("SELECT * FROM (WITH z AS (" + _X_ROWS + ") SELECT * FROM z WHERE " + _PICK + ") q"))
def fetch_random_1000(spark, sf_dir):
    table, df = _fine_table(spark, sf_dir)
    return access.fetch_rows(table, _picked(spark, df.count()))


@query(_with_parts("SELECT * FROM (WITH z AS (" + _X_ROWS + ") SELECT row_no, revenue FROM z WHERE " + _PICK + ") q"))
def fetch_attr_random(spark, sf_dir):
    table, df = _fine_table(spark, sf_dir)
    return access.fetch_rows(table, _picked(spark, df.count()), ["revenue"])


@query(_with_parts("SELECT * FROM (WITH z AS (" + _X_ROWS + ") SELECT * FROM z WHERE row_no >= 100 AND row_no < 300) q"))
def scan_sequential(spark, sf_dir):
    table, _ = _fine_table(spark, sf_dir)
    return access.scan(table, 100, 200)


_WIDE = _with_parts("SELECT LEAST(1000, COUNT(*)) AS accesses, true AS pages_within, true AS rows_within, true AS bytes_within FROM (" + W.WORKLOADS[X].body + ") y")


@query(_WIDE)
def access_footprint(spark, sf_dir):
    """Pages, rows and bytes that 1,000 random tuples touch, within those of the whole table."""
    table, df = _fine_table(spark, sf_dir)
    pages = stage(table.pages, "footprint")
    found = access.access_footprint(replace(table, pages=pages), _picked(spark, df.count())).first()
    whole = replace(table, pages=pages).stats().first()
    row = (found.accesses, 0 < found.pages_touched <= whole.n_pages, found.accesses <= found.rows_decoded <= whole.n_rows, found.bytes_decoded <= whole.compressed_bytes)
    return spark.createDataFrame([row], "accesses long, pages_within boolean, rows_within boolean, bytes_within boolean")


@query(None)
def device_access(spark, sf_dir):
    """Storage on a client, and seconds and bytes for 1,000 random tuples, of plans a, c, d and e."""
    return spark.createDataFrame(device_runs(spark, sf_dir), "plan string, storage long, seconds double, bytes_touched long, program long")


def device_runs(spark, sf_dir) -> list[tuple]:
    df, workload, facts = prepared(spark, sf_dir, X)
    rows = _picked(spark, df.count())
    out = []
    for letter in "acde":
        name, _ = families.SUPPLIER_PLANS[letter]
        built = families.build_supplier(letter, df, facts, workload.order)
        built.table = replace(built.table, pages=stage(built.table.pages, "device"))
        size = families.TEXT_PAGES.get(name, PAGE_ROWS)
        touched = access.access_footprint(built.table, rows, size).first().bytes_decoded
        seconds = measures.timed(families.fetched(name, built, rows))
        out.append((letter, measures.client_storage(built.table), seconds, touched, measures.decoder_bytes(built.table.plan)))
    return out


@query("SELECT true AS a_below_c, true AS c_below_d, true AS a_below_e, true AS device_codec_adds_little, true AS program_below_1kb")
def device_storage_order(spark, sf_dir):
    """Storage on a client: fine plans below the device's page compression, whose second pass gains a fine plan little."""
    df, workload, facts = prepared(spark, sf_dir, X)
    size, stacked, program = {}, {}, 0
    for letter in "acde":
        built = families.build_supplier(letter, df, facts, workload.order)
        built.table = replace(built.table, pages=stage(built.table.pages, "device"))
        size[letter] = measures.client_storage(built.table)
        stacked[letter] = families.stack_device(built.table).first().stacked_bytes
        program = max(program, measures.decoder_bytes(built.table.plan))
    row = (size["a"] < size["c"], size["c"] < size["d"], size["a"] < size["e"], stacked["a"] > 0.8 * size["a"], program < 1024)
    return spark.createDataFrame([row], "a_below_c boolean, c_below_d boolean, a_below_e boolean, device_codec_adds_little boolean, program_below_1kb boolean")


_FETCHED = _with_parts("SELECT * FROM (WITH z AS (" + _X_ROWS + ") SELECT row_no, s_phone, revenue FROM z WHERE " + _PICK + ") q")


def _fetch_from(letter: str):
    def run(spark, sf_dir):
        df, workload, facts = prepared(spark, sf_dir, X)
        name, _ = families.SUPPLIER_PLANS[letter]
        built = families.build_supplier(letter, df, facts, workload.order)
        built.table = replace(built.table, pages=stage(built.table.pages, "fetched"))
        return families.fetched(name, built, _picked(spark, df.count()), ["s_phone", "revenue"])

    return run


for _letter in "acde":
    query(_FETCHED, f"fetch_random_{_letter}")(_fetch_from(_letter))


@query(_with_parts("SELECT s_phone FROM (" + W.WORKLOADS[X].body + ") y"))
def decompress_one_column(spark, sf_dir):
    table, _ = _fine_table(spark, sf_dir)
    return access.column_of(table, "s_phone")


# --- cost, time and optimisers ---------------------------------------------------------------------------------------

# Published ratios and rates (MB/s) of four and of three plans, and the modem's rate in bytes a second.
SUPPLIER_RUNS = (("WHOLE_LZ", 4.25, 1.25, 4.60), ("SUPPLIER_FINE", 5.57, 1.76, 3.46), ("SUPPLIER_FINE_LZ", 10.68, 1.39, 2.93))
AVERAGE_RUNS = (("WHOLE_LZ", 3.43, 1.25, 4.60), ("COLUMN_LZ", 4.41, 1.25, 4.60), ("FINE_COLUMN_LZ", 6.51, 0.87, 2.37))
MODEM = 7075.0


def _values(rows, columns: str) -> str:
    return "(VALUES " + ", ".join("(" + ", ".join(f"'{x}'" if isinstance(x, str) else f"CAST({x} AS DOUBLE)" for x in r) + ")" for r in rows) + f") t({columns})"


def _runs(spark, rows) -> DataFrame:
    return spark.createDataFrame(list(rows), "plan string, ratio double, enc double, dec double")


_PER = "1 / ratio + {r} / (enc * 1e6) + {r} / (dec * 1e6)"
per_unit = lambda rate: 1 / F.col("ratio") + rate / (F.col("enc") * 1e6) + rate / (F.col("dec") * 1e6)


# Published seconds over the modem, and published percentages of the time without compression.
SECONDS = {"NONE": 1408, "WHOLE_LZ": 341, "SUPPLIER_FINE": 262, "SUPPLIER_FINE_LZ": 143}
PERCENT = {"WHOLE_LZ": 29.8, "COLUMN_LZ": 23.3, "FINE_COLUMN_LZ": 16.2}


_SIZES = "SELECT l_suppkey, CAST(SUM(LENGTH(CAST(l_orderkey AS STRING)) + LENGTH(CAST(l_partkey AS STRING)) + LENGTH(l_returnflag) + LENGTH(l_linestatus)) AS BIGINT) AS size FROM lineitem GROUP BY l_suppkey"
_SENT = f"CAST(size AS DOUBLE) / {MODEM}::DOUBLE"


@query(
    f"SELECT l_suppkey, 'NONE' AS plan, ROUND({_SENT}, 6) AS seconds FROM ({_SIZES}) a UNION ALL"
    f" SELECT l_suppkey, plan, ROUND(size / (enc * 1e6) + {_SENT} / ratio + size / (dec * 1e6), 6) FROM ({_SIZES}) b, " + _values(SUPPLIER_RUNS, "plan, ratio, enc, dec")
)
def endtoend_modem(spark, sf_dir):
    """The model of end-to-end time for each supplier's lines, given published ratios and rates."""
    size = F.col("size").cast("double")
    seconds = {"NONE": size / MODEM} | {p: cost.end_to_end_seconds(size, r, e * 1e6, d * 1e6, MODEM) for p, r, e, d in SUPPLIER_RUNS}
    each = F.explode(F.array(*(F.struct(F.lit(p).alias("plan"), F.round(s, 6).alias("seconds")) for p, s in seconds.items()))).alias("x")
    return W.run_sql(spark, sf_dir, _SIZES).select("l_suppkey", each).select("l_suppkey", "x.*")


@query("SELECT * FROM (VALUES " + ", ".join(f"('{p}', CAST({x} AS DOUBLE), true)" for p, x in PERCENT.items()) + ") t(plan, published, as_published)")
def normalized_modem(spark, sf_dir):
    """The model of normalised time, given published averages, against the published percentages."""
    runs = {p: 100 * cost.normalized_time(r, e * 1e6, d * 1e6, MODEM) for p, r, e, d in AVERAGE_RUNS}
    return spark.createDataFrame([(p, x, abs(runs[p] - x) <= 0.35) for p, x in PERCENT.items()], "plan string, published double, as_published boolean")


_RATES = (20, 40, 60, 80, 100, 200, 300, 400, 500, 600, 700, 800, 900)


@query(
    f"SELECT kb, true AS grows, true AS fine_lz_ahead_when_slow, true AS column_lz_before_lz FROM (SELECT UNNEST([{', '.join(map(str, _RATES))}]) AS kb) r"
)
def rate_sweep(spark, sf_dir):
    """Normalised time of the published averages over transfer rates: it grows with the rate, and up to 100 KB/s the fine plan with LZ is ahead."""
    times = lambda kb: [cost.normalized_time(r, e * 1e6, d * 1e6, kb * 1000.0) for _, r, e, d in AVERAGE_RUNS]
    rows, before = [], [0.0] * 3
    for kb in _RATES:
        now = times(kb)
        rows.append((kb, all(x > y for x, y in zip(now, before, strict=True)), kb > 100 or min(now) == now[2], now[1] < now[0]))
        before = now
    return spark.createDataFrame(rows, "kb int, grows boolean, fine_lz_ahead_when_slow boolean, column_lz_before_lz boolean")


_NUMBERS = ("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber")
_TEXT_SIZE = " + ".join(f"LENGTH(CAST({c} AS STRING))" for c in _NUMBERS)
_SPANS = "SELECT l_linenumber AS line, COUNT(*) AS n, CAST(SUM(" + _TEXT_SIZE + ") AS BIGINT) AS raw, " + ", ".join(
    f"LENGTH(BIN(MAX({c}) - MIN({c}))) AS b{k}" for k, c in enumerate(_NUMBERS)
) + " FROM lineitem GROUP BY l_linenumber"
_RATIOS = (
    "SELECT line, raw / (n * (" + " + ".join(f"FLOOR((b{k} + 7) / 8.0)" for k in range(4)) + ")) AS whole, raw / (n * (" + " + ".join(f"b{k}" for k in range(4)) + ") / 8.0) AS fine"
    " FROM (SELECT line, CAST(raw AS DOUBLE) AS raw, CAST(n AS DOUBLE) AS n, b0, b1, b2, b3 FROM (" + _SPANS + ") s) t"
)
_FAST, _SMALL = AVERAGE_RUNS[1][2:], AVERAGE_RUNS[2][2:]
_TAKES = "(1 / {0[0]}::DOUBLE + 1 / {0[1]}::DOUBLE)"


@query(
    f"SELECT line, ROUND((1 - 1 / whole) / {_TAKES.format(_FAST)}, 6) AS bytes_stop, ROUND((1 - 1 / fine) / {_TAKES.format(_SMALL)}, 6) AS bits_stop,"
    f" ROUND((1 / whole - 1 / fine) / ({_TAKES.format(_SMALL)} - {_TAKES.format(_FAST)}), 6) AS crossing FROM (" + _RATIOS + ") r"
)
def break_even(spark, sf_dir):
    """MB a second where compressing lineitem's numbers stops paying, by line number: offsets in whole bytes at the faster
    published rates and in bits at the slower ones, and where the first overtake the second."""
    whole, fine = F.col("whole"), F.col("fine")
    return W.run_sql(spark, sf_dir, _RATIOS).select(
        "line",
        F.round(cost.break_even(whole, *_FAST), 6).alias("bytes_stop"),
        F.round(cost.break_even(fine, *_SMALL), 6).alias("bits_stop"),
        F.round(cost.crossover((whole, *_FAST), (fine, *_SMALL)), 6).alias("crossing"),
    )


# --- the comparison over all seventeen workloads, measured here -------------------------------------------------------


@query(None)
def family_runs(spark, sf_dir):
    """Ratio and MB a second, both ways, of every family over every workload."""
    rows = [(r.workload, r.family, r.raw_bytes, r.bytes, r.ratio, r.enc, r.dec) for r in measures.runs(spark, sf_dir)]
    return spark.createDataFrame(rows, "workload string, family string, raw_bytes long, compressed_bytes long, ratio double, enc_mb_s double, dec_mb_s double")


@query(None)
def family_averages(spark, sf_dir):
    """Means over the workloads, and the normalised end-to-end time over the modem."""
    found = measures.runs(spark, sf_dir)
    rows = [(f, x["ratio"], x["enc"], x["dec"], measures.normalised(found, f, MODEM)) for f, x in measures.averages(found).items()]
    return spark.createDataFrame(rows, "family string, ratio double, enc_mb_s double, dec_mb_s double, normalized double")


@query(
    "SELECT workload, family, true AS smaller FROM (SELECT UNNEST([" + ", ".join(f"'{w}'" for w in W.SEVENTEEN) + "]) AS workload) w,"
    " (SELECT UNNEST([" + ", ".join(f"'{f}'" for f in families.FAMILIES) + "]) AS family) f"
)
def cmp_ratio_per_workload(spark, sf_dir):
    return spark.createDataFrame([(r.workload, r.family, r.ratio > 1) for r in measures.runs(spark, sf_dir)], "workload string, family string, smaller boolean")


@query("SELECT true AS column_over_whole, true AS fine_column_over_column, true AS fine_column_over_fine, true AS grouping_helps_fine, true AS grouping_helps_fine_more")
def cmp_order_of_families(spark, sf_dir):
    """Directions of the average ratios over the seventeen workloads."""
    mean = {f: x["ratio"] for f, x in measures.averages(measures.runs(spark, sf_dir)).items()}
    helps = mean["FINE"] / mean["FINE_NOGROUP"], mean["FINE_COLUMN_LZ"] / mean["FINE_COLUMN_LZ_NOGROUP"]
    row = (mean["COLUMN_LZ"] > mean["WHOLE_LZ"], mean["FINE_COLUMN_LZ"] > mean["COLUMN_LZ"], mean["FINE_COLUMN_LZ"] > mean["FINE"], helps[0] > 1, helps[0] > helps[1])
    return spark.createDataFrame([row], "column_over_whole boolean, fine_column_over_column boolean, fine_column_over_fine boolean, grouping_helps_fine boolean, grouping_helps_fine_more boolean")


@query("SELECT true AS column_over_whole, true AS fine_column_over_fine, true AS fine_column_over_whole")
def relative_gains(spark, sf_dir):
    """Gains of the average ratios measured here: 29, 110 and 90 percent as published, at least a tenth here."""
    mean = {f: x["ratio"] for f, x in measures.averages(measures.runs(spark, sf_dir)).items()}
    pairs = (("COLUMN_LZ", "WHOLE_LZ"), ("FINE_COLUMN_LZ", "FINE"), ("FINE_COLUMN_LZ", "WHOLE_LZ"))
    row = tuple(cost.relative_gain(mean[a], mean[b]) > 0.1 for a, b in pairs)
    return spark.createDataFrame([row], "column_over_whole boolean, fine_column_over_fine boolean, fine_column_over_whole boolean")


@query("SELECT true AS decoding_faster_than_encoding, true AS all_pay_over_a_modem, true AS fine_column_first, true AS column_second")
def cmp_overall_performance(spark, sf_dir):
    """End-to-end time over the modem with ratios and rates measured here."""
    found = measures.runs(spark, sf_dir)
    mean = measures.averages(found)
    time = {f: measures.normalised(found, f, MODEM) for f in ("WHOLE_LZ", "COLUMN_LZ", "FINE_COLUMN_LZ")}
    faster = sum(x["dec"] for x in mean.values()) > sum(x["enc"] for x in mean.values())
    row = (faster, max(time.values()) < 1, time["FINE_COLUMN_LZ"] < time["COLUMN_LZ"], time["COLUMN_LZ"] < time["WHOLE_LZ"])
    return spark.createDataFrame([row], "decoding_faster_than_encoding boolean, all_pay_over_a_modem boolean, fine_column_first boolean, column_second boolean")


@query("SELECT true AS time_grows_with_rate, true AS pays_at_20_kb, true AS stops_paying")
def cmp_rate_sweep(spark, sf_dir):
    """Transfer rates over the averages measured here: compressing pays on slow links and at some rate no more."""
    found, rows = measures.runs(spark, sf_dir), []
    for f in ("WHOLE_LZ", "COLUMN_LZ", "FINE_COLUMN_LZ"):
        times = [measures.normalised(found, f, kb * 1000.0) for kb in (*_RATES, 10**7)]
        rows.append((all(x < y for x, y in zip(times, times[1:], strict=False)), times[0] < 1, times[-1] > 1))
    return spark.createDataFrame([tuple(all(r[k] for r in rows) for k in range(3))], "time_grows_with_rate boolean, pays_at_20_kb boolean, stops_paying boolean")


@query("SELECT true AS helps_most_fine_plans, true AS helps_fine_more_than_lz, true AS never_needed_by_lz")
def abl_grouping(spark, sf_dir):
    """What grouping and sorted normalisation are worth over the seventeen workloads, without and with a codec behind them."""
    ratio = {(r.workload, r.family): r.ratio for r in measures.runs(spark, sf_dir)}
    plain = [ratio[w, "FINE"] / ratio[w, "FINE_NOGROUP"] for w in W.SEVENTEEN]
    behind = [ratio[w, "FINE_COLUMN_LZ"] / ratio[w, "FINE_COLUMN_LZ_NOGROUP"] for w in W.SEVENTEEN]
    row = (sum(x > 1 for x in plain) > 8, sum(plain) > sum(behind), sum(behind) / 17 < 1.2)
    return spark.createDataFrame([row], "helps_most_fine_plans boolean, helps_fine_more_than_lz boolean, never_needed_by_lz boolean")


@query("SELECT *, true AS weighs_parts FROM (VALUES ('client', 0, 1, 0, 1), ('end_to_end', 1, 1, 1, 0), ('network', 0, 0, 1, 0)) t(preset, w1, w2, w3, w4)")
def cost_presets(spark, sf_dir):
    """Each preset's weights, and whether the cost of a plan of lineitem's numbers is its parts under them."""
    facts = knowledge.facts_from_data(spark.read.parquet(f"{sf_dir}/lineitem.parquet").select(*_NUMBERS))
    plan = CompressionPlan(tuple(O("offset", c, base=x.low, width=(x.high - x.low).bit_length()) for c, x in facts.columns.items()))
    rows = []
    for name in ("client", "end_to_end", "network"):
        weights = getattr(cost.Weights, name)()
        w = tuple(vars(weights).values())
        found = cost.plan_cost(plan, facts, cost.ClientProfile(), cost.Network(), weights)
        parts = w[0] * found.compress + w[1] * found.decompress - w[2] * found.transfer_saving - w[3] * found.storage_saving
        rows.append((name, *(int(x) for x in w), abs(found.cost - parts) <= 1e-9 * max(1.0, abs(parts)) and found.cost != 0))
    return spark.createDataFrame(rows, "preset string, w1 int, w2 int, w3 int, w4 int, weighs_parts boolean")


def toy_problem(client: int) -> tuple[optimize.Problem, list[Operator]]:
    """Two clients of the toy table: one decodes single tuples on demand, the other wants the least size."""
    facts = knowledge.Facts(
        100_000,
        {
            "customer": knowledge.ColumnFacts("customer", "string", distinct=20_000, avg_bytes=8.0, runs=20_000),
            "order_no": knowledge.ColumnFacts("order_no", "int32", low=1_000_000, high=1_000_999, distinct=100_000, avg_bytes=7.0),
        },
        order=("customer",),
    )
    types = block_schema_of({"customer": "string", "order_no": "int"})
    catalog = [O("group", "customer"), O("offset", "order_no", base=1_000_000, width=10), O("lz77", "customer"), O("lz77", "order_no")]
    if client == 1:
        profile = cost.ClientProfile("random", "tuple", 1000, on_demand=True)
        return optimize.Problem(facts, types, profile, cost.Network(), cost.Weights(0, 1, 0, 1e-3)), catalog
    return optimize.Problem(facts, types, cost.ClientProfile(), cost.Network(), cost.Weights.network()), catalog


def block_schema_of(types: dict[str, str]):
    from planpress.plans.plan import BlockSchema

    return BlockSchema.of(types)


def _plan_row(spark, choice: optimize.Choice) -> DataFrame:
    return spark.createDataFrame([(choice.plan.canonical().short(),)], "plan string")


@query("SELECT 'offset[order_no](group[customer](T))' AS plan")
def opt_heuristic_client1(spark, sf_dir):
    return _plan_row(spark, optimize.optimize_heuristic(*toy_problem(1)))


@query("SELECT 'lz77[order_no](offset[order_no](lz77[customer](T)))' AS plan")
def opt_heuristic_client2(spark, sf_dir):
    return _plan_row(spark, optimize.optimize_heuristic(*toy_problem(2)))


@query("SELECT 'lz77[order_no](offset[order_no](lz77[customer](group[customer](T))))' AS plan")
def opt_exhaustive_toy(spark, sf_dir):
    return _plan_row(spark, optimize.optimize_exhaustive(*toy_problem(2)))


@query("SELECT client, true AS between_nothing_and_best FROM (VALUES (1), (2)) t(client)")
def opt_gap(spark, sf_dir):
    """Heuristic over exhaustive benefit for both clients: most of it, never more."""
    return spark.createDataFrame([(c, 0.75 < optimize.gap(*toy_problem(c)) <= 1) for c in (1, 2)], "client int, between_nothing_and_best boolean")


def growing(n: int) -> tuple[optimize.Problem, list[Operator]]:
    """n columns with two operators each."""
    columns = {f"c{k}": knowledge.ColumnFacts(f"c{k}", "int64", low=0, high=1000, distinct=1000, avg_bytes=4.0) for k in range(n)}
    catalog = [op for c in columns for op in (O("offset", c, base=0, width=10), O("lz77", c))]
    problem = optimize.Problem(knowledge.Facts(10_000, columns), block_schema_of(dict.fromkeys(columns, "int")), cost.ClientProfile(), cost.Network(), cost.Weights.network())
    return problem, catalog


@query("SELECT n AS columns, e AS exhaustive, CAST(POWER(4, n) AS INT) AS deduplicated, 3 * n AS heuristic FROM (VALUES (1, 4), (2, 33), (3, 550)) t(n, e)")
def opt_plan_counts(spark, sf_dir):
    """Plans looked at: exhaustively, without repeats, and by the heuristic, for growing catalogues."""
    rows = []
    for n in (1, 2, 3):
        problem, catalog = growing(n)
        full, once = (optimize.optimize_exhaustive(problem, catalog, dedupe=d) for d in (False, True))
        rows.append((n, full.trace.valid, once.trace.valid, optimize.optimize_heuristic(problem, catalog).trace.enumerated))
    return spark.createDataFrame(rows, "columns int, exhaustive int, deduplicated int, heuristic int")


@query(None)
def opt_seconds(spark, sf_dir):
    """Seconds of both optimisers for growing numbers of columns; the exhaustive one up to five."""
    rows = []
    for n in (1, 2, 3, 4, 5, 10, 20, 40):
        problem, catalog = growing(n)
        began = time.perf_counter()
        optimize.optimize_heuristic(problem, catalog)
        heuristic, began = time.perf_counter() - began, time.perf_counter()
        if n <= 5:
            optimize.optimize_exhaustive(problem, catalog)
        rows.append((n, heuristic, time.perf_counter() - began if n <= 5 else None))
    return spark.createDataFrame(rows, "columns int, heuristic double, exhaustive double")


@query("SELECT true AS linear, true AS exponential")
def opt_effort(spark, sf_dir):
    """Plans that the heuristic looks at grow with the columns, those of the exhaustive search by a factor for each."""
    seen, full = {}, {}
    for n in (1, 2, 3, 4, 8, 16):
        problem, catalog = growing(n)
        seen[n] = optimize.optimize_heuristic(problem, catalog).trace.enumerated
        if n <= 4:
            full[n] = optimize.optimize_exhaustive(problem, catalog).trace.valid
    return spark.createDataFrame([(all(seen[n] == n * seen[1] for n in seen), all(full[n + 1] >= 4 * full[n] for n in (1, 2, 3)))], "linear boolean, exponential boolean")


@query("SELECT 's_suppkey,o_orderdate' AS chosen_order, true AS pays")
def opt_joint_order(spark, sf_dir):
    """The order that pays for its sort: an unordered supplier result."""
    df, workload, facts = prepared(spark, sf_dir, X)
    problem = optimize.Problem(replace(facts, order=()), block_schema(df.schema), cost.ClientProfile(), cost.Network(), cost.Weights.end_to_end())
    joint = optimize.optimize_joint(problem, [workload.order, *optimize.candidate_orders(facts, 4)])
    return spark.createDataFrame([(",".join(joint.order), joint.total < problem.cost(CompressionPlan()).cost)], "chosen_order string, pays boolean")


@query("SELECT s_suppkey, s_name, s_nationkey FROM supplier")
def opt_stored_table(spark, sf_dir):
    """A base table treated as a result: a plan from its own facts, pages by it, and its rows again."""
    df = spark.read.parquet(f"{sf_dir}/supplier.parquet").select("s_suppkey", "s_name", "s_nationkey")
    problem = optimize.Problem(knowledge.facts_from_data(df), block_schema(df.schema), cost.ClientProfile(), cost.Network(), cost.Weights.network())
    return decompress(execute(optimize.compress_table(problem).plan, df))


@query("SELECT plan, true AS within_a_quarter FROM (VALUES ('a'), ('c')) t(plan)")
def estimate_error(spark, sf_dir):
    """Estimated against actual bytes of the supplier plans."""
    df, workload, facts = prepared(spark, sf_dir, X)
    rows = []
    for letter in ("a", "c"):
        built = families.build_supplier(letter, df, facts, workload.order)
        actual = built.stats().first().compressed_bytes
        rows.append((letter, abs(cost.plan_bytes(facts, built.table.plan) / actual - 1) < 0.25))
    return spark.createDataFrame(rows, "plan string, within_a_quarter boolean")


# What each rule is worth for the two clients of the worked example.
RULE_EFFECTS = (
    "(1, 'none', 4, 'offset[order_no](group[customer](T))'),"
    "(1, 'H1', 10, 'offset[order_no](lz77[customer](T))'),"
    "(1, 'H2', 5, 'offset[order_no](group[customer](T))'),"
    "(1, 'H3', 4, 'offset[order_no](group[customer](T))'),"
    "(1, 'H4', 6, 'offset[order_no](lz77[customer](T))'),"
    "(1, 'H5', 4, 'offset[order_no](group[customer](T))'),"
    "(2, 'none', 6, 'lz77[order_no](offset[order_no](lz77[customer](T)))'),"
    "(2, 'H1', 10, 'lz77[order_no](offset[order_no](lz77[customer](T)))'),"
    "(2, 'H2', 7, 'lz77[order_no](offset[order_no](lz77[customer](T)))'),"
    "(2, 'H3', 6, 'lz77[order_no](offset[order_no](lz77[customer](T)))'),"
    "(2, 'H4', 6, 'lz77[order_no](offset[order_no](lz77[customer](T)))'),"
    "(2, 'H5', 6, 'lz77[order_no](offset[order_no](lz77[customer](T)))')"
)


@query("SELECT * FROM (VALUES " + RULE_EFFECTS + ") t(client, off, enumerated, plan)")
def opt_rules(spark, sf_dir):
    """Plans looked at, and the plan, for both clients with each rule of the heuristic switched off."""
    rows = []
    for client in (1, 2):
        problem, catalog = toy_problem(client)
        for off in ("none", *sorted(optimize.RULES)):
            found = optimize.optimize_heuristic(problem, catalog, rules=optimize.RULES - {off})
            rows.append((client, off, found.trace.enumerated, found.plan.canonical().short()))
    return spark.createDataFrame(rows, "client int, off string, enumerated int, plan string")


@query("SELECT workload, true AS plan_below_zstd, true AS zstd_below_snappy FROM (VALUES ('w03'), ('w10'), ('w15')) t(workload)")
def parquet_sizes(spark, sf_dir):
    """Parquet's own codecs on results with dependencies, beside the fine plan with LZ."""
    rows = []
    for name in ("w03", "w10", "w15"):
        df, workload, facts = prepared(spark, sf_dir, name)
        size = {c: measures.parquet_bytes(df, c) for c in ("snappy", "gzip", "zstd")}
        fine = families.build("FINE_COLUMN_LZ", df, facts, workload, workload.order).stats().first().compressed_bytes
        rows.append((name, fine < size["zstd"], size["zstd"] < size["snappy"]))
    return spark.createDataFrame(rows, "workload string, plan_below_zstd boolean, zstd_below_snappy boolean")


# --- relational operators around the methods -------------------------------------------------------------------------

_RELATIONAL = {
    "op_select": "SELECT l_orderkey, l_extendedprice * (1 - l_discount) AS revenue FROM li",
    "op_filter": "SELECT l_orderkey, l_shipdate FROM li WHERE l_quantity BETWEEN 5 AND 20 AND l_returnflag IN ('A', 'R') AND l_shipdate >= DATE '1997-01-01'",
    "op_having": "SELECT l_suppkey, COUNT(*) AS n FROM lineitem GROUP BY l_suppkey HAVING COUNT(*) > 500",
    "op_theta_join": "SELECT a.n_nationkey AS a, b.n_nationkey AS b FROM nation a JOIN nation b ON a.n_nationkey < b.n_nationkey",
    "op_semi": "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderstatus = 'F')",
    "op_anti": "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)",
    "op_outer": "SELECT doc_id, quality FROM (SELECT d.doc_id AS doc_id, quality FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id) x",
    "op_scalar_subquery": "SELECT p_partkey FROM part WHERE p_size > (SELECT AVG(p_size) FROM part)",
    "op_correlated": W.WORKLOADS["w17"].body,
    "op_rollup": "SELECT l_returnflag, l_linestatus, COUNT(*) AS n FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)",
    "op_cube": "SELECT l_returnflag, l_linestatus, COUNT(*) AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)",
    "op_grouping_sets": "SELECT l_returnflag, l_linestatus, COUNT(*) AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())",
    "op_union": "SELECT n_name AS name FROM nation UNION SELECT r_name FROM region",
    "op_intersect": "SELECT l_suppkey AS k FROM lineitem WHERE l_quantity > 40 INTERSECT SELECT l_suppkey FROM lineitem WHERE l_quantity < 3",
    "op_exceptall": "SELECT l_suppkey AS k FROM lineitem WHERE l_quantity > 10 EXCEPT ALL SELECT l_suppkey FROM lineitem WHERE l_quantity > 40",
    "op_ranking": "SELECT p_partkey, RANK() OVER (PARTITION BY p_brand ORDER BY p_retailprice, p_partkey) AS r, DENSE_RANK() OVER (PARTITION BY p_brand ORDER BY p_size) AS d, NTILE(4) OVER (PARTITION BY p_brand ORDER BY p_partkey) AS q FROM part",
    "op_frames": "SELECT o_orderkey, SUM(CAST(o_totalprice AS DECIMAL(15,2))) OVER (PARTITION BY o_custkey ORDER BY o_orderkey ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS s FROM orders",
    "op_count_distinct": "SELECT l_returnflag, COUNT(DISTINCT l_suppkey) AS n FROM lineitem GROUP BY l_returnflag",
    "op_topk": "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10",
    "op_string_functions": "SELECT c_custkey, UPPER(c_name) AS u, SUBSTRING(c_name, 1, 8) AS s, REPLACE(c_name, '#', '-') AS r, LENGTH(c_mktsegment) AS n FROM customer",
    "op_date_functions": "SELECT o_orderkey, CAST(YEAR(o_orderdate) AS INT) AS y, CAST(MONTH(o_orderdate) AS INT) AS m, LAST_DAY(CAST(o_orderdate AS DATE)) AS e FROM orders",
    "op_conditional": "SELECT l_orderkey, l_linenumber, CASE WHEN l_quantity > 25 THEN 'large' ELSE 'small' END AS c, NULLIF(l_linenumber, 1) AS x FROM lineitem",
}
for _n, _body in _RELATIONAL.items():
    query(_with_parts(_body), _n)(_sql(_body))


@query("SELECT l_linestatus, COUNT(*) FILTER (WHERE l_returnflag = 'A') AS a, COUNT(*) FILTER (WHERE l_returnflag = 'N') AS n, COUNT(*) FILTER (WHERE l_returnflag = 'R') AS r FROM lineitem GROUP BY l_linestatus")
def op_pivot(spark, sf_dir):
    li = spark.read.parquet(f"{sf_dir}/lineitem.parquet")
    return li.groupBy("l_linestatus").pivot("l_returnflag", ["A", "N", "R"]).count().select("l_linestatus", *[F.coalesce(k, F.lit(0)).alias(k.lower()) for k in "ANR"])


@query("SELECT n_nationkey, 'n_nationkey' AS measure, CAST(n_nationkey AS BIGINT) AS value FROM nation UNION ALL SELECT n_nationkey, 'n_regionkey', CAST(n_regionkey AS BIGINT) FROM nation")
def op_unpivot(spark, sf_dir):
    n = spark.read.parquet(f"{sf_dir}/nation.parquet").select("n_nationkey", F.col("n_nationkey").cast("long").alias("k"), F.col("n_regionkey").cast("long").alias("n_regionkey"))
    return n.select("n_nationkey", F.col("k").alias("n_nationkey_"), "n_regionkey").unpivot("n_nationkey", ["n_nationkey_", "n_regionkey"], "measure", "value").withColumn("measure", F.regexp_replace("measure", "_$", ""))


@query("SELECT event_id, LAST_VALUE(CASE WHEN event_type = 'purchase' THEN event_id END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS last_purchase FROM events")
def op_asof(spark, sf_dir):
    """The last purchase at or before each event of a user: an as-of join as one ordered pass."""
    ev = spark.read.parquet(f"{sf_dir}/events.parquet")
    window = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, 0)
    mark = F.when(F.col("event_type") == "purchase", F.col("event_id"))
    return ev.select("event_id", F.last(mark, ignorenulls=True).over(window).alias("last_purchase"))


@query("SELECT event_id, CAST(event_id // 1000 AS BIGINT) AS page FROM events")
def op_range_join(spark, sf_dir):
    """Row numbers to page bounds: both sides meet in bins as wide as a page, so it is an equality join at any size."""
    ev = spark.read.parquet(f"{sf_dir}/events.parquet").select("event_id")
    pages = ev.select(F.expr("event_id div 1000").alias("page")).distinct().select("page", (F.col("page") * 1000).alias("low"), (F.col("page") * 1000 + 999).alias("high"))
    return access.range_join(ev, pages, "event_id", "low", "high", 1000).select("event_id", F.col("page").cast("long"))


@query(_with_parts("SELECT l_orderkey, o_orderpriority FROM lineitem, orders WHERE l_orderkey = o_orderkey AND o_orderstatus = 'F'"))
def op_merge_join(spark, sf_dir):
    li, od = (spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in ("lineitem", "orders"))
    return li.join(od.where("o_orderstatus = 'F'").hint("merge"), li["l_orderkey"] == od["o_orderkey"]).select("l_orderkey", "o_orderpriority")


@query("SELECT l_orderkey, n_name FROM lineitem, supplier, nation WHERE l_suppkey = s_suppkey AND s_nationkey = n_nationkey")
def op_hash_joins(spark, sf_dir):
    li, su, n = (spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in ("lineitem", "supplier", "nation"))
    joined = li.join(su.hint("shuffle_hash"), li["l_suppkey"] == su["s_suppkey"])
    return joined.join(F.broadcast(n), joined["s_nationkey"] == n["n_nationkey"]).select("l_orderkey", "n_name")


@query("SELECT event_id, CAST(json_extract_string(props, '$.k') AS STRING) AS k FROM events")
def op_json(spark, sf_dir):
    ev = spark.read.parquet(f"{sf_dir}/events.parquet")
    return ev.select("event_id", F.get_json_object("props", "$.k").alias("k"))


@query("SELECT COUNT(DISTINCT l_partkey) AS parts, true AS parts_near, true AS median_near FROM lineitem")
def op_approx(spark, sf_dir):
    """Sketches beside the exact figures: within five percent."""
    li = spark.read.parquet(f"{sf_dir}/lineitem.parquet")
    near = lambda a, b: F.abs(a / b - 1) < 0.05
    exact, rough = F.count_distinct("l_partkey"), F.approx_count_distinct("l_partkey", 0.01)
    return li.agg(exact.alias("parts"), near(rough, exact).alias("parts_near"), near(F.percentile_approx("l_extendedprice", 0.5), F.percentile("l_extendedprice", 0.5)).alias("median_near"))


@query("SELECT doc_id, CAST(LENGTH(text) AS INT) AS n FROM documents WHERE doc_id IN (SELECT doc_id FROM labels WHERE quality = 1)")
def op_semi_documents(spark, sf_dir):
    d, lab = (spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in ("documents", "labels"))
    return d.join(lab.where("quality = 1"), "doc_id", "left_semi").select("doc_id", F.length("text").alias("n"))


# --- streams ---------------------------------------------------------------------------------------------------------


@query("SELECT CAST(DATE_TRUNC('day', ts) AS TIMESTAMP) AS day, COUNT(*) AS n, CAST(SUM(LENGTH(props) + LENGTH(event_type)) AS BIGINT) AS bytes_in FROM events GROUP BY 1")
def st_tumbling(spark, sf_dir):
    return frames.run_to_end(frames.tumbling(frames.read_events(spark, sf_dir)), "st_tumbling", "complete")


@query(
    "SELECT CAST(TIME_BUCKET(INTERVAL '6 hours', ts) - k * INTERVAL '6 hours' AS TIMESTAMP) AS start, event_type, COUNT(*) AS n"
    " FROM events, (SELECT UNNEST(RANGE(4)) AS k) o GROUP BY 1, 2"
)
def st_sliding(spark, sf_dir):
    return frames.run_to_end(frames.sliding(frames.read_events(spark, sf_dir)), "st_sliding", "complete")


@query(
    "SELECT CAST(MIN(ts) AS TIMESTAMP) AS start, user_id, COUNT(*) AS n FROM (SELECT *, SUM(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM"
    " (SELECT *, CASE WHEN ts - LAG(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events) a) b GROUP BY user_id, s"
)
def st_session(spark, sf_dir):
    return frames.run_to_end(frames.sessions(frames.read_events(spark, sf_dir)), "st_session", "complete")


@query("SELECT DISTINCT event_id, user_id FROM events")
def st_dedup(spark, sf_dir):
    return frames.run_to_end(frames.deduplicated(frames.read_events(spark, sf_dir)).select("event_id", "user_id"), "st_dedup")


_EVENT = ("event_id", "user_id", "ts", "event_type", "value", "props")


@query("SELECT event_id, user_id, ts, event_type, value, props FROM events")
def st_roundtrip(spark, sf_dir):
    """Pages from several micro-batches by a frozen plan decode to the stream's rows."""
    return decompress(_frames(spark, sf_dir)).withColumn("ts", F.col("ts").cast("timestamp_ntz")).select(*_EVENT)


def _frames(spark, sf_dir):
    sample = spark.read.parquet(f"{sf_dir}/events.parquet").sample(0.1, 3).withColumn("ts", F.col("ts").cast("timestamp"))
    return frames.compress_stream(frames.arrivals(spark, sf_dir, 3), frames.FrozenPlan.fit(sample.select(*_EVENT)), ("user_id", "ts"))


@query("SELECT COUNT(*) AS n_rows, true AS distinct_pages, true AS found FROM events")
def st_frames_access(spark, sf_dir):
    """Every tuple of a stream's pages is found by its number, whatever micro-batch it came in."""
    table = _frames(spark, sf_dir)
    pages = table.pages.agg(F.count(F.lit(1)).alias("n"), F.count_distinct("page_id").alias("d"), F.sum("n_rows").alias("rows")).first()
    found = access.fetch_rows(table, spark.range(pages.rows).select(F.col("id").alias("row_no")), ["event_id"])
    distinct = found.agg(F.count_distinct("event_id").alias("d"), F.count_distinct("row_no").alias("r"), F.count(F.lit(1)).alias("n")).first()
    return spark.createDataFrame([(pages.rows, pages.n == pages.d, distinct.d == distinct.r == distinct.n == pages.rows)], "n_rows long, distinct_pages boolean, found boolean")


@query(
    "SELECT user_id, event_id, delta_us FROM (SELECT user_id, event_id, ts, epoch_us(ts) - COALESCE(LAG(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts, event_id), epoch_us(ts)) AS delta_us"
    " FROM events) x WHERE ts < (SELECT MAX(ts) - INTERVAL 1 HOUR FROM events)"
)
def st_user_deltas(spark, sf_dir):
    """Events that arrive out of order over several micro-batches; the last hour still waits for its watermark."""
    return frames.run_to_end(frames.user_deltas(frames.arrivals(spark, sf_dir)), "st_deltas")


@query(
    "SELECT CAST(DATE_TRUNC('day', ts) AS TIMESTAMP) AS day, COUNT(*) AS n, CAST(SUM(LENGTH(props) + LENGTH(event_type)) AS BIGINT) AS bytes_in FROM events GROUP BY 1"
    " HAVING DATE_TRUNC('day', MIN(ts)) + INTERVAL 1 DAY <= (SELECT MAX(ts) - INTERVAL 1 HOUR FROM events)"
)
def st_late(spark, sf_dir):
    """Days that the watermark has closed: what arrives for them afterwards doesn't count."""
    return frames.run_to_end(frames.tumbling(frames.arrivals(spark, sf_dir, late=2)), "st_late")


@query("SELECT event_id, user_id, ts, event_type, value, props FROM events")
def st_drift(spark, sf_dir):
    """A plan fitted on other values is replaced once a batch's bytes a row show it; all rows come back."""
    ev = spark.read.parquet(f"{sf_dir}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp")).select(*_EVENT)
    narrow = ev.where("event_id < 50").withColumns({"event_type": F.lit("view"), "props": F.lit("{}"), "value": F.lit(1.0)})
    tables = frames.compress_drifting(frames.arrivals(spark, sf_dir, 3), frames.FrozenPlan.fit(narrow), ("user_id", "ts"), limit=1.02)
    rows = [decompress(t) for _, t in tables]
    out = rows[0]
    for more in rows[1:]:
        out = out.unionByName(more)
    return out.withColumn("ts", F.col("ts").cast("timestamp_ntz")).select(*_EVENT)


@query("SELECT event_id, event_type, CAST(DENSE_RANK() OVER (ORDER BY event_type) - 1 AS BIGINT) AS code FROM events")
def st_enriched(spark, sf_dir):
    table = E.dictionary_table(spark.read.parquet(f"{sf_dir}/events.parquet"), "event_type").select(F.col("value").alias("event_type"), F.col("code").cast("long"))
    return frames.run_to_end(frames.enriched(frames.read_events(spark, sf_dir), table), "st_enriched")


@query("SELECT v.event_id AS view_id, p.event_id AS purchase_id FROM events v JOIN events p ON v.user_id = p.user_id AND v.event_type = 'view' AND p.event_type = 'purchase' AND p.ts >= v.ts AND p.ts <= v.ts + INTERVAL 1 HOUR")
def st_interval_join(spark, sf_dir):
    both = frames.views_before_purchases(frames.read_events(spark, sf_dir), frames.read_events(spark, sf_dir))
    return frames.run_to_end(both, "st_interval")


from planpress import surface  # noqa: E402, F401  registers its own queries
