"""Headline figures: index builds and sizes, workloads at the published range sizes, rivals, and the published sweeps.

``BENCH_SF_DIR`` (default /root/testdata/sf0.1) and ``BENCH_CPUS`` (default 8). Prints one JSON line.
"""

from __future__ import annotations

import json
import os
import time

from pyspark.sql import SparkSession

#: Depth, queries, block target in bytes, buffer in blocks.
H, N, K, BUFFERED = 8, 500, 4096, 20


def main() -> None:
    sf, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", "12g").config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from pyspark.sql import functions as F

    from bitpyramid.operators import baselines, measures
    from bitpyramid.operators.build import packed, pyramid_of
    from bitpyramid.operators.execute import lru_replay, range_count, run_counts, trace, working_set
    from bitpyramid.plans.planner import plan
    from bitpyramid.plans.workload import RANGES, workload
    from bitpyramid.sources.tables import cells, stored_bytes, written

    seconds: dict[str, float] = {}
    found: dict[str, object] = {}

    def timed(name: str, make) -> object:  # noqa: ANN001
        began = time.time()
        got = make()
        seconds[name] = round(time.time() - began, 3)
        return got

    def counted(df) -> int:  # noqa: ANN001
        return df.agg({"cnt": "sum"}).first()[0]

    def broken_down(q, p, buffer: int, **how) -> dict:  # noqa: ANN001
        """Where the time of a workload goes; seconds of reading and operating are added up over tasks."""
        began = time.time()
        rows = plan(q, p, **how)
        selected = time.time()
        total = run_counts(rows, p, buffer).agg(*[F.sum(c).alias(c) for c in ("cnt", "reads", "read_bytes", "read_s", "op_s")]).first()
        return {"select_s": round(selected - began, 3), "run_s": round(time.time() - selected, 3), "read_s": round(total.read_s or 0, 3), "op_s": round(total.op_s or 0, 3), "reads": total.reads, "read_bytes": total.read_bytes, "cnt": total.cnt}

    spark.range(1000).selectExpr("sum(id)").collect()
    for name in ("uniform", "hotspot"):
        points = written(cells(spark, sf, name, H), "bench")
        p = timed(f"build_{name}", lambda: pyramid_of(spark, sf, name, H, "arrival", K))
        z = timed(f"build_zorder_{name}", lambda: pyramid_of(spark, sf, name, H, "z", K))
        for label, index in (("arrival", p), ("zorder", z)):
            found[f"index_mb_{label}_{name}"] = round(sum(r.bytes for r in measures.index_size(index.catalog).collect()) / 1e6, 3)
            found[f"stored_mb_{label}_{name}"] = round((stored_bytes(index.payload) + stored_bytes(index.catalog)) / 1e6, 3)
        rivals = {
            "hilbert_btree": (timed(f"build_hilbert_btree_{name}", lambda: baselines.hilbert_index(points, H)), lambda q, i: baselines.hilbert_btree_count(q, i, H)),
            "prefix_paths": (timed(f"build_prefix_paths_{name}", lambda: baselines.prefix_index(points, H)), lambda q, i: baselines.prefix_count(q, i, H)),
        }
        for label, pages in (("rtree", baselines.rtree_pages), ("rstar", baselines.rstar_pages), ("hilbert_rtree", baselines.hilbert_pages)):
            rivals[label] = (timed(f"build_{label}_{name}", lambda: baselines.page_tree(pages(points, H))), baselines.paged_count)
        for label, (index, _) in rivals.items():
            found[f"stored_mb_{label}_{name}"] = round(sum(stored_bytes(t) for t in ((index.pages, index.nodes) if label.endswith(("tree", "rstar")) and label != "hilbert_btree" else (index,))) / 1e6, 3)
        timed(f"hierarchy_{name}", lambda: (z.hierarchy(), z.charged()))
        for kind in ("cut", "leaf_only"):  # code is compiled before seconds count
            counted(range_count(workload(spark, 10, RANGES["1"], H), z, kind=kind))
        for r in ("0p5", "1", "5"):
            q = written(workload(spark, N, RANGES[r], H), "workload")
            truth = timed(f"scan_{name}_{r}", lambda: counted(baselines.scan_count(q, points)))
            ways = {
                "cut": lambda: range_count(q, z, buffer=BUFFERED * K), "cut_block_exact": lambda: range_count(q, z, io_mode="block_exact", buffer=BUFFERED * K), "leaf_only": lambda: range_count(q, z, kind="leaf_only", buffer=BUFFERED * K),
                "cut_catalog": lambda: range_count(q, z, strategy="catalog"), "zrange": lambda: baselines.zrange_count(q, points, H),
            } | {label: lambda label=label: rivals[label][1](q, rivals[label][0]) for label in rivals}
            for label, run in ways.items():
                assert timed(f"{label}_{name}_{r}", lambda: counted(run())) == truth, (label, name, r)
            for label, how in (("leaf_only", {"kind": "leaf_only"}), ("cut", {}), ("cut_block_exact", {"io_mode": "block_exact"})):
                got = broken_down(q, z, BUFFERED * K, **how)
                assert got.pop("cnt") == truth
                found[f"breakdown_{label}_{name}_{r}"] = got | {"operations": plan(q, z, **how).count()}
        # Sweeps at 5 %: block size, buffer, number of queries, depth.
        q = workload(spark, N, RANGES["5"], H)
        found[f"block_size_{name}"] = {}
        for k in (512, 1024, 4096, 16384, 65536):
            began = time.time()
            other = packed(z, k)
            built = time.time() - began
            found[f"block_size_{name}"][k] = {"pack_s": round(built, 3)} | broken_down(q, other, BUFFERED * k, io_mode="block_exact")
        found[f"buffer_{name}"] = {b: broken_down(q, z, b * K, io_mode="block_exact") for b in (1, 2, 5, 20, 100)}
        accesses = written(trace(plan(q, z, io_mode="block_exact"), z), "trace")
        found[f"buffer_misses_{name}"] = {r.capacity // K: r.misses for r in lru_replay(accesses, [K * c for c in (2, 3, 5, 10, 20, 100)]).orderBy("capacity").collect()}
        ws = working_set(accesses).first()
        found[f"working_set_{name}"] = [ws.least, round(ws.total / ws.nodes, 3) if ws.nodes else None, ws.most, ws.nodes]
        found[f"queries_{name}"] = {n: broken_down(workload(spark, n, RANGES["1"], H), z, BUFFERED * K, io_mode="block_exact") for n in (100, 500, 1000, 2000)}
    found["depth_uniform"] = {}
    for h in (7, 8, 9):
        deep = pyramid_of(spark, sf, "uniform", h, "z", K)
        deep.hierarchy(), deep.charged()
        found["depth_uniform"][h] = broken_down(workload(spark, N, RANGES["1"], h), deep, BUFFERED * K, io_mode="block_exact")
    print(json.dumps({"metric": "workloads_total", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": sf.rsplit("sf", 1)[-1], "measures": found}))


if __name__ == "__main__":
    main()
