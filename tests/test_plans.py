"""Plans: type checks, partial order, text form, worked examples, optimisers, and the cost model."""

import pytest

from planpress import catalogue as C
from planpress.plans import cost, optimize
from planpress.plans.execute import PageCodec, block_schema, decompress, execute, read_compressed, verify, write_compressed
from planpress.plans.knowledge import FD, fd_closure
from planpress.plans.plan import BlockSchema, CompressionPlan, Operator, parse_plan, refines
from planpress.session import scratch
from planpress.sources import workloads as W

O = Operator.of  # noqa: E741


@pytest.fixture
def types():
    return BlockSchema.of({"customer": "string", "order_no": "int", "day": "date"})


def test_refinement_is_a_partial_order():
    assert refines("VALUE", "RELATION") and refines("RUN", "PAGE_COLUMN") and refines("TUPLE", "PAGE_ALL")
    assert not refines("PAGE_COLUMN", "VALUE") and not refines("TUPLE", "COLUMN") and not refines("EQUAL", "PAGE_COLUMN")


def test_fine_after_coarse_is_rejected(types):
    plan = CompressionPlan.of(O("lz77", "order_no"), O("offset", "order_no", base=0))
    assert not plan.is_valid(types)
    with pytest.raises(ValueError):
        plan.check(types)


def test_granularity_is_the_reason_when_types_fit(types):
    plan = CompressionPlan.of(O("lz77", "order_no"), O("huffman", "order_no"))
    assert "granularity" in plan.violations(types)[0].reason


def test_wrong_type_is_rejected(types):
    assert "data type" in CompressionPlan.of(O("calendar", "order_no", ref="day", months=3)).violations(types)[0].reason
    assert CompressionPlan.of(O("offset", "nowhere", base=0)).violations(types)[0].reason == "unknown column"


def test_commuting_operators_give_one_plan(types):
    one = CompressionPlan.of(O("group", "customer"), O("offset", "order_no", base=1000000))
    other = CompressionPlan.of(*reversed(one.ops))
    assert one.equivalent(other) and one.precedence() == set()
    both = CompressionPlan.of(O("offset", "order_no", base=1), O("lz77", "order_no"))
    assert both.precedence() == {(0, 1)} and not both.equivalent(CompressionPlan.of(*reversed(both.ops)))


def test_text_form_round_trip():
    plan = CompressionPlan.of(O("dictionary", "customer", values=("a]b", 'q"', "c, d")), O("lz77", "customer", "order_no", granularity="PAGE_ALL"))
    assert parse_plan(plan.render()) == plan


def test_schema_round_trip(types):
    done = CompressionPlan.of(O("group", "customer"), O("lz77", "customer")).check(types)
    assert BlockSchema.from_json(done.to_json()) == done
    assert done.types == types.types


def test_toy_blocks_in_either_order(spark):
    df = W.toy(spark)
    ops = [O("group", "customer"), O("offset", "order_no", base=1000000, width=10)]
    pages = [execute(CompressionPlan.of(*x), df, ("row_no",), partitions=1).pages.collect() for x in (ops, ops[::-1])]
    assert pages[0] == pages[1]


def test_store_and_read_back(spark, tiny):
    df = W.result(spark, tiny, "w03")
    plan = CompressionPlan.of(O("sorted_normalize", "o_orderkey", "o_orderdate", keys=("o_orderkey",)), O("delta_rows", "o_orderkey"), O("lz77", "l_discount"))
    path = scratch(spark, "stored")
    write_compressed(execute(plan, df, ("o_orderkey",), page_rows=64), path)
    back = read_compressed(spark, path)
    assert back.plan == plan and verify(back, df).first().ok
    assert back.pages.count() > 1


def test_many_small_pages_and_partitions(spark, tiny):
    for name in ("w01", "w07", "w10"):
        df, workload, facts = C.prepared(spark, tiny, name)
        from planpress.plans import families

        table = execute(families.plan_fine(df, facts, workload), df, workload.order, page_rows=50, partitions=3)
        assert verify(table, df).first().ok


def test_only_wanted_blocks_are_needed(spark, tiny):
    df, workload, facts = C.prepared(spark, tiny, "x21_bounded")
    from planpress.plans import families

    codec = PageCodec(families.plan_supplier_fine(facts), df.schema)
    assert codec.blobs_of(["l_shipdate"]) == ["o_orderdate", "l_shipdate"]
    assert codec.blobs_of(["s_phone"]) == ["s_phone", "__starts_0"]


def test_execution_has_one_exchange(spark, tiny):
    df = spark.read.parquet(f"{tiny}/lineitem.parquet").select("l_orderkey", "l_partkey")
    table = execute(CompressionPlan.of(O("offset", "l_partkey", base=0)), df, ("l_orderkey",))
    text = table.pages._jdf.queryExecution().executedPlan().toString()
    assert text.count("Exchange rangepartitioning") == 1 and "SinglePartition" not in text
    plain = execute(CompressionPlan.of(O("offset", "l_partkey", base=0)), df, None)
    assert "Exchange" not in plain.pages._jdf.queryExecution().executedPlan().toString()


def test_two_clients():
    first = optimize.optimize_heuristic(*C.toy_problem(1)).plan.canonical().short()
    second = optimize.optimize_heuristic(*C.toy_problem(2)).plan.canonical().short()
    assert first == "offset[order_no](group[customer](T))"
    assert second == "lz77[order_no](offset[order_no](lz77[customer](T)))"


def test_exhaustive_is_never_worse():
    for client in (1, 2):
        problem, catalog = C.toy_problem(client)
        best = optimize.optimize_exhaustive(problem, catalog)
        assert best.cost.cost <= optimize.optimize_heuristic(problem, catalog).cost.cost
        assert best.cost.cost == pytest.approx(optimize.optimize_exhaustive(problem, catalog, dedupe=False).cost.cost)


def test_rules_can_be_switched_off():
    problem, catalog = C.toy_problem(1)
    without = optimize.optimize_heuristic(problem, catalog, rules=optimize.RULES - {"H4"})
    assert without.trace.enumerated >= optimize.optimize_heuristic(problem, catalog).trace.enumerated


def test_fast_network_means_no_compression():
    problem, catalog = C.toy_problem(2)
    fast = optimize.Problem(problem.facts, problem.types, problem.client, cost.Network(1e12), cost.Weights.end_to_end())
    assert optimize.optimize_heuristic(fast, catalog).plan.ops == ()
    assert problem.cost(CompressionPlan()).cost == 0


def test_end_to_end_model():
    seconds = [cost.end_to_end_seconds(9961600.0, r, e * 1e6, d * 1e6, 7075.0) for _, r, e, d in C.SUPPLIER_RUNS]
    assert [round(x) for x in seconds] == pytest.approx([341, 262, 143], abs=1)
    share = [100 * cost.normalized_time(r, e * 1e6, d * 1e6, 7075.0) for _, r, e, d in C.AVERAGE_RUNS]
    assert share == pytest.approx([29.8, 23.3, 16.2], abs=0.3)


def test_dependencies_close():
    closed = fd_closure([FD("a", ("b",)), FD("b", ("c",))], [("c", "d")])
    assert closed["a"] == {"b", "c", "d"}


def test_sampled_facts_stay_lossless(spark, tiny):
    df = spark.read.parquet(f"{tiny}/part.parquet").select("p_partkey", "p_name", "p_size")
    plan = CompressionPlan.of(O("offset", "p_size", base=10, width=3), O("dictionary", "p_name", values=("x",)), O("nibble", "p_partkey", alphabet="01234"))
    table = execute(plan, df, ("p_partkey",))
    assert verify(table, df).first().ok


def test_block_schema_of_results(spark, tiny):
    df = W.result(spark, tiny, "x21_bounded")
    assert dict(block_schema(df.schema).types)["revenue"] == "decimal"
    assert decompress(execute(CompressionPlan(), df, ("s_suppkey",)), ["revenue"]).columns == ["revenue"]
