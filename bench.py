"""Benchmark: headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; one JSON line.

``python bench.py --report`` also prints the comparison tables (indexes, access figures,
maintenance against rebuild) to standard error.
"""

from __future__ import annotations

import json
import os
import sys
import time

ROOT = os.path.dirname(os.path.abspath(__file__))
os.environ["PYTHONPATH"] = ROOT + os.pathsep + os.environ.get("PYTHONPATH", "")
sys.path.insert(0, ROOT)

from pyspark.sql import DataFrame, SparkSession  # noqa: E402
from pyspark.sql import functions as F  # noqa: E402

from cohesion.contract.graph_cases import _query_vertices  # noqa: E402
from cohesion.plans import baselines as bl  # noqa: E402
from cohesion.plans import maintain as mt  # noqa: E402
from cohesion.plans.index import CohesionIndex, build_index  # noqa: E402
from cohesion.plans.planar import PlanarIndex  # noqa: E402
from cohesion.session import build_session, materialise  # noqa: E402
from cohesion.sources.graphs import graph_view  # noqa: E402

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")


class Clock:
    def __init__(self):
        self.seconds: dict[str, float] = {}

    def run(self, name: str, make):
        begin = time.time()
        out = make()
        if isinstance(out, DataFrame):
            out.write.format("noop").mode("overwrite").save()
        self.seconds[name] = round(time.time() - begin, 3)
        return out


def half_pair(index: CohesionIndex) -> tuple[int, int]:
    """Parameters near half of their maxima, walked down until the core is not empty."""
    row = index.members.agg(F.max("alpha").alias("a"), F.max("beta").alias("b")).first()
    a, b = max(1, (row.a or 1) // 2), max(1, (row.b or 1) // 2)
    while (a > 1 or b > 1) and not index.members.where((F.col("alpha") >= a) & (F.col("beta") >= b)).head(1):
        a, b = max(1, a - 1), max(1, b - 1)
    return a, b


def headline(spark: SparkSession, clock: Clock) -> tuple[CohesionIndex, tuple[int, int], list[int]]:
    edges = {name: materialise(graph_view(spark, SF_DIR, name), name) for name in ("g1", "g2", "g3", "g4")}
    index = None
    for name in ("g4", "g3", "g2", "g1"):
        index = clock.run(f"build_{name}", lambda n=name: build_index(edges[n]))
    pair = half_pair(index)
    core = index._taken(index.members.where((F.col("alpha") >= pair[0]) & (F.col("beta") >= pair[1])).withColumn("qa", F.lit(pair[0])).withColumn("qb", F.lit(pair[1]))).select("vid")
    sample = _query_vertices(core, 100)
    index.adjacency()
    clock.run("community_one", lambda: index.community(sample[0], *pair))
    asked = spark.createDataFrame([(i, q, *pair) for i, q in enumerate(sample)], "qid long, q long, alpha int, beta int")
    clock.run("community_batch_100", lambda: index.communities(asked).groupBy("qid").agg(F.count("*").alias("n")))
    clock.run("core_search", lambda: index.core_search(*pair))
    planar = PlanarIndex.build(index)
    clock.run("core_search_planar", lambda: planar.core_search(*pair))
    picked = edges["g4"].where("(u * 31 + v * 17) % 997 < 20").limit(64)
    small = build_index(edges["g4"])
    clock.run("maintain_delete_g4", lambda: mt.maintain(small, deletes=picked).index.members)
    return index, pair, sample


def stored_bytes(spark: SparkSession, *frames: DataFrame) -> int:
    """Bytes of frames as files, read from the written copies of them."""
    total = 0
    for frame in frames:
        place = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(materialise(frame, "sized")._written_path)
        total += place.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getContentSummary(place).getLength()
    return total


def report(spark: SparkSession, index: CohesionIndex, pair: tuple[int, int], sample: list[int]) -> None:
    """Build time, size, access and mean query time of every index, and the maintenance series, to standard error."""
    say = lambda *x: print(*x, file=sys.stderr, flush=True)
    say("stats", index.stats().first().asDict(), "pair", pair)
    for mode in ("alpha", "threshold", "bridged"):
        say(mode, build_index(index.edges, mode).access(sample[0], *pair))
    clock = Clock()
    for i, q in enumerate(sample[:10]):
        clock.run(f"q{i}", lambda q=q: index.community(q, *pair))
    say("summary", "bytes", stored_bytes(spark, index.members, index.links), "mean seconds of single queries", round(sum(clock.seconds.values()) / max(1, len(clock.seconds)), 3))
    for kind in (bl.LevelListIndex, bl.LevelTreeIndex, bl.FrontierIndex, bl.NestedTreeIndex):
        clock = Clock()
        other = clock.run("build", lambda k=kind: k(index.edges))
        clock.run("core_search", lambda: other.core_search(*pair))
        clock.run("community", lambda: other.community(sample[0], *pair))
        tables = [getattr(other, name) for name in ("lists", "members", "nodes", "pairs") if isinstance(getattr(other, name, None), DataFrame)] or [other.index.members, other.index.links]
        say(kind.__name__, clock.seconds, "stored", other.stored(), "bytes", stored_bytes(spark, *tables), "fetched", other.fetched(sample[0], *pair))
    edges = materialise(graph_view(spark, SF_DIR, "g4"), "g4")
    small = build_index(edges)
    hashed = F.xxhash64("u", "v")
    absent = edges.select("u").distinct().withColumn("v", F.pmod(F.xxhash64("u"), F.lit(1000))).join(edges, ["u", "v"], "left_anti")
    for n in (1, 32, 1024):
        clock = Clock()
        gone, new = materialise(edges.orderBy(hashed, "u", "v").limit(n), "gone"), materialise(absent.orderBy(hashed, "u", "v").limit(n), "new")
        clock.run("insert", lambda: mt.maintain(small, inserts=new).index.members)
        clock.run("delete", lambda: mt.maintain(small, deletes=gone).index.members)
        clock.run("rebuild", lambda: mt.rebuild(edges, inserts=new).members)
        say("maintain", n, clock.seconds)


def main() -> None:
    spark = build_session("bench", f"local[{CPUS}]", spark__driver__memory="12g", spark__sql__shuffle__partitions=CPUS, spark__ui__showConsoleProgress="false")
    spark.sparkContext.setLogLevel("ERROR")
    clock = Clock()
    found = headline(spark, clock)
    print(json.dumps({"metric": "total_seconds", "value": round(sum(clock.seconds.values()), 3), "unit": "sec", "queries": clock.seconds, "sf": os.path.basename(SF_DIR.rstrip("/"))}), flush=True)
    if "--report" in sys.argv:
        report(spark, *found)
    spark.stop()


if __name__ == "__main__":
    main()
