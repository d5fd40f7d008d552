"""Ratios and throughputs of plan families over workloads."""

from __future__ import annotations

import time
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass, replace

from pyspark.sql import DataFrame, SparkSession

from planpress.plans import cost, families, knowledge
from planpress.plans.execute import CompressedTable, decompress, in_order
from planpress.plans.knowledge import FD, PairFact
from planpress.plans.plan import CompressionPlan
from planpress.session import stage
from planpress.sources import workloads as W


def prepared(spark: SparkSession, sf_dir: str, name: str) -> tuple[DataFrame, W.Workload, knowledge.Facts]:
    workload = W.WORKLOADS[name]
    df = stage(W.result(spark, sf_dir, name), name)
    pairs = (PairFact("l_shipdate", "o_orderdate", 3),) if name == "x21_bounded" else ()
    fds = (FD(*workload.fd),) if workload.fd else ()
    return df, workload, knowledge.facts_from_data(df, workload.order, fds, pairs)


def ratios(spark: SparkSession, sf_dir: str, name: str, chosen: tuple[str, ...] = families.FAMILIES) -> dict[str, float]:
    """Uncompressed text bytes over compressed bytes, metadata included, of each family."""
    df, workload, facts = prepared(spark, sf_dir, name)
    raw = knowledge.raw_bytes(df).first().raw_bytes
    out = {}
    for family in chosen:
        size = families.build(family, df, facts, workload, workload.order).stats().first().compressed_bytes
        out[family] = raw / max(1, size)
    return out


def timed(df: DataFrame) -> float:
    """Seconds to run a frame to the end without keeping it."""
    began = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began


def throughput(spark: SparkSession, sf_dir: str, name: str, family: str) -> dict[str, float]:
    """Uncompressed bytes a second, compressing and decompressing, besides the ratio."""
    df, workload, facts = prepared(spark, sf_dir, name)
    raw = knowledge.raw_bytes(df).first().raw_bytes
    built = families.build(family, df, facts, workload, workload.order)
    enc = timed(built.table.pages)
    pages = stage(built.table.pages, "pages")
    kept = families.CompressedTable(pages, built.table.plan, built.table.schema)
    dec = timed(decompress(kept))
    size = kept.stats().first().compressed_bytes
    return {"raw_bytes": raw, "ratio": raw / max(1, size), "enc_mb_s": raw / enc / 1e6, "dec_mb_s": raw / dec / 1e6}


def summarize(rows: list[dict[str, float]], rate: float = 7075.0) -> dict[str, float]:
    """Means over workloads, and the mean normalised time at a transfer rate."""
    n = max(1, len(rows))
    mean = {k: sum(r[k] for r in rows) / n for k in ("ratio", "enc_mb_s", "dec_mb_s")}
    times = [cost.normalized_time(r["ratio"], r["enc_mb_s"] * 1e6, r["dec_mb_s"] * 1e6, rate) for r in rows]
    return mean | {"normalized_time": sum(times) / n}


def decoder_bytes(plan: CompressionPlan) -> int:
    """Bytes of compiled code of the methods that decode a plan, two an instruction: what a client's program grows by."""
    import dis

    from planpress.operators import methods as M

    known = {op.method for op in plan.ops if op.method in M.DECODE}
    known |= {"uncoarse"} if any(op.kind == "coarse" for op in plan.ops) else set()
    return sum(2 * len(list(dis.get_instructions(M.uncoarse if m == "uncoarse" else M.DECODE[m]))) for m in known)


def client_storage(table: CompressedTable) -> int:
    """What a client keeps: the compressed result and the code that decodes it."""
    return table.stats().first().compressed_bytes + decoder_bytes(table.plan)


@dataclass(frozen=True)
class Run:
    """One family over one workload."""

    workload: str
    family: str
    raw_bytes: int
    bytes: int
    compress_seconds: float
    decompress_seconds: float

    @property
    def ratio(self) -> float:
        return self.raw_bytes / max(1, self.bytes)

    @property
    def enc(self) -> float:
        """MB a second, of uncompressed bytes."""
        return self.raw_bytes / self.compress_seconds / 1e6

    @property
    def dec(self) -> float:
        return self.raw_bytes / self.decompress_seconds / 1e6


def runs(spark: SparkSession, sf_dir: str, names: list[str] | None = None, workers: int = 3) -> list[Run]:
    """All families over the seventeen workloads, measured anew; some workloads at a time.

    A result is put into its order and written once; every family then starts from there, so its seconds are those of
    the methods. For rates without others in the way, workers is one.
    """
    with ThreadPoolExecutor(workers) as pool:
        return [r for part in pool.map(lambda name: _runs_of(spark, sf_dir, name), names or W.SEVENTEEN) for r in part]


def _runs_of(spark: SparkSession, sf_dir: str, name: str) -> list[Run]:
    workload, out = W.WORKLOADS[name], []
    df = stage(in_order(W.result(spark, sf_dir, name), workload.order), name)
    facts = knowledge.facts_from_data(df, workload.order, (FD(*workload.fd),) if workload.fd else ())
    raw = knowledge.raw_bytes(df).first().raw_bytes
    for family in families.FAMILIES:
        built = families.build(family, df, facts, workload, None)
        began = time.perf_counter()
        pages = stage(built.table.pages, "pages")
        enc = time.perf_counter() - began
        kept = replace(built.table, pages=pages)
        out.append(Run(name, family, raw, kept.stats().first().compressed_bytes, enc, timed(decompress(kept))))
    return out


def averages(found: list[Run]) -> dict[str, dict[str, float]]:
    """Means over the workloads for each family: ratio, MB a second both ways."""
    out = {}
    for family in families.FAMILIES:
        own = [r for r in found if r.family == family]
        out[family] = {k: sum(getattr(r, k) for r in own) / max(1, len(own)) for k in ("ratio", "enc", "dec")}
    return out


def normalised(found: list[Run], family: str, rate: float) -> float:
    """Mean end-to-end time of a family at a transfer rate, against no compression."""
    own = [cost.normalized_time(r.ratio, r.enc * 1e6, r.dec * 1e6, rate) for r in found if r.family == family]
    return sum(own) / max(1, len(own))


def parquet_bytes(df: DataFrame, codec: str) -> int:
    """What Parquet with a codec of its own takes, footers included."""
    from planpress.session import scratch

    path = scratch(df.sparkSession, f"parquet_{codec}")
    df.write.option("compression", codec).parquet(path)
    files = df.sparkSession.read.format("binaryFile").option("pathGlobFilter", "*.parquet").load(path)
    return files.agg({"length": "sum"}).first()[0] or 0


def access_seconds(table, rows: DataFrame, columns: list[str] | None = None) -> float:
    """Seconds to fetch tuples by their numbers."""
    from planpress.plans.access import fetch_rows

    return timed(fetch_rows(table, rows, columns))
