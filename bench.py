"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

Seconds are of the second of two runs into the noop sink, so compiling isn't counted. Besides the queries, the line
carries ratios, throughputs and end-to-end times of the plan families over all seventeen workloads, storage and access of
the supplier plans.
"""

from __future__ import annotations

import json
import os
import sys
import tempfile
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

HEADLINE = (
    "x21_bounded x21_literal w01 w03 w09 w10 w16 rt_heuristic rt_whole_lz_w01 rt_column_lz_w01 rt_fine_w01 rt_fine_column_lz_w01"
    " rt_supplier_a rt_supplier_b fetch_random_1000 enc_calendar sorted_norm_starts st_roundtrip"
).split()


def main() -> None:
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    from planpress import catalogue, measures
    from planpress.plans import families, knowledge
    from planpress.session import build

    spark = build(cpus, "bench", spark__checkpoint__dir=tempfile.mkdtemp(prefix="planpress-bench-"))
    spark.sparkContext.setLogLevel("ERROR")
    seconds = {}
    for name in HEADLINE:
        for _ in range(2):
            began = time.perf_counter()
            catalogue.QUERIES[name](spark, sf_dir).write.format("noop").mode("overwrite").save()
            seconds[name] = round(time.perf_counter() - began, 3)
    found = measures.runs(spark, sf_dir, workers=1)
    means = measures.averages(found)
    modem = {f: measures.normalised(found, f, catalogue.MODEM) for f in families.FAMILIES}
    rates = {r.family: {"raw_bytes": r.raw_bytes, "ratio": r.ratio, "enc_mb_s": r.enc, "dec_mb_s": r.dec} for r in found if r.workload == "w01"}
    supplier = {}
    for letter in families.SUPPLIER_PLANS:
        df, workload, facts = catalogue.prepared(spark, sf_dir, "x21_bounded")
        raw = knowledge.raw_bytes(df).first().raw_bytes
        size = families.build_supplier(letter, df, facts, workload.order).stats().first().compressed_bytes
        supplier[letter] = round(raw / size, 3)
    device = catalogue.device_runs(spark, sf_dir)
    spark.stop()
    line = {
        "metric": "headline_seconds",
        "value": round(sum(seconds.values()), 3),
        "unit": "sec",
        "queries": seconds,
        "sf": os.path.basename(os.path.normpath(sf_dir)).removeprefix("sf"),
        "mean_ratio": {f: round(x["ratio"], 3) for f, x in means.items()},
        "mean_enc_mb_s": {f: round(x["enc"], 3) for f, x in means.items()},
        "mean_dec_mb_s": {f: round(x["dec"], 3) for f, x in means.items()},
        "normalized_time": {f: round(x, 4) for f, x in modem.items()},
        "ratio_per_workload": {f: {r.workload: round(r.ratio, 2) for r in found if r.family == f} for f in families.FAMILIES},
        "workloads_compared": len({r.workload for r in found}),
        "device_access": [[x if isinstance(x, str) else round(x, 3) for x in row] for row in device],
        "w01_rates": {f: {k: round(v, 3) for k, v in r.items()} for f, r in rates.items()},
        "supplier_ratio": supplier,
    }
    print(json.dumps(line))


if __name__ == "__main__":
    main()
