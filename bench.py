"""Headline workloads of the engine on one machine; prints one JSON line.

Indexes are built once and stored; every query is then timed from the stored files, median of the warm runs. ``measures``
holds what the method's cost model speaks of: candidates, bytes, accesses of the rank-merging baseline, leaf pages;
``cpu`` the CPU seconds of a run apart from its elapsed time; ``factors`` times of the baselines over ours. Sections that
would begin after ``BENCH_SECONDS`` are left out and named in ``skipped``.
"""

from __future__ import annotations

import json
import os
import shutil
import statistics
import subprocess
import sys
import tempfile
import time

ROOT = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, ROOT)
os.environ["PYTHONPATH"] = os.pathsep.join(x for x in (ROOT, os.environ.get("PYTHONPATH", "")) if x)

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
RUNS = int(os.environ.get("BENCH_RUNS", "3"))
SECONDS = float(os.environ.get("BENCH_SECONDS", "420"))
#: Jittered copies of the objects for growth with their number.
COPIES = [int(x) for x in os.environ.get("BENCH_COPIES", "8,32").split(",") if x]
BEGAN = time.perf_counter()


def cpu_seconds() -> float:
    """CPU time so far of this process and all below it (the JVM and its Python workers)."""
    tick, rows, parent = os.sysconf("SC_CLK_TCK"), {}, {}
    for pid in filter(str.isdigit, os.listdir("/proc")):
        try:
            with open(f"/proc/{pid}/stat") as f:
                x = f.read().rpartition(")")[2].split()
        except OSError:
            continue
        parent[int(pid)], rows[int(pid)] = int(x[1]), sum(map(int, x[11:15]))
    own = {os.getpid()}
    while more := {p for p, q in parent.items() if q in own and p not in own}:
        own |= more
    return sum(rows.get(p, 0) for p in own) / tick


def session(cpus: str):
    from pyspark.sql import SparkSession

    spark = (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", "8g").config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").config("spark.sql.files.maxPartitionBytes", "8m").getOrCreate()
    )
    spark.sparkContext.setLogLevel("OFF")
    return spark


class Clock:
    def __init__(self):
        self.seconds, self.cold, self.cpu, self.measures, self.factors, self.skipped = {}, {}, {}, {}, {}, []

    def timed(self, name: str, f, runs: int = RUNS):
        took = []
        for _ in range(runs + 1):
            start, used = time.perf_counter(), cpu_seconds()
            out = f()
            took.append(time.perf_counter() - start)
        self.cpu[name] = round(cpu_seconds() - used, 2)
        self.cold[name], self.seconds[name] = round(took[0], 3), round(statistics.median(took[1:] or took), 3)
        return out

    def late(self, section: str) -> bool:
        if time.perf_counter() - BEGAN > SECONDS:
            self.skipped.append(section)
            return True
        return False


def on_fewer_cores(path: str, points: str, cpus: str) -> None:
    """The search of a stored index with so many cores, for the parent's speed-up table."""
    from cellbound import workloads as W
    from cellbound.functions import metrics as M
    from cellbound.plans.model import multi_object
    from cellbound.sources import store

    spark = session(cpus)
    W.ship(spark)
    index = store.read_index(spark, path)
    q = multi_object("ord9", json.loads(points), M.L2SQ, k=15)
    clock = Clock()
    clock.timed("knn", lambda: index.candidates(q).count(), 2)
    print(json.dumps(clock.seconds["knn"]))


def main() -> None:
    from pyspark.sql import functions as F

    from cellbound import workloads as W
    from cellbound.functions import metrics as M
    from cellbound.functions.combine import AND, AVG
    from cellbound.functions.normalise import Normaliser
    from cellbound.operators import leaves, ranked
    from cellbound.operators.grid import encode
    from cellbound.operators.measures import io_model
    from cellbound.operators.search import CellBoundIndex, scan_knn
    from cellbound.plans.model import ComplexQuery, FeatureTerm, RefObject, multi_object
    from cellbound.sources import store
    from cellbound.sources.features import extract

    spark = session(CPUS)
    home = tempfile.mkdtemp(prefix="cellbound-bench-")
    clock = Clock()
    timed, measures, factors = clock.timed, clock.measures, clock.factors
    try:
        built: dict[str, object] = {}
        for name, features in (("emb", ["e9", "e30", "e45", "e64"]), ("ord", ["ord9"]), ("line", ["line4"])):
            start = time.perf_counter()
            store.write_index(W.index_of(spark, SF_DIR, features), f"{home}/{name}", int(CPUS))
            clock.seconds[f"build_{name}"] = round(time.perf_counter() - start, 3)
            built[name] = store.read_index(spark, f"{home}/{name}")
        where = {"e9": "emb", "e30": "emb", "e45": "emb", "e64": "emb", "ord9": "ord", "line4": "line"}
        known: dict[tuple, list] = {}

        def refs(feature: str, n: int, best: bool):
            """n reference objects: random ones, or one and its nearest neighbours."""
            if (feature, n, best) not in known:
                index = built[where[feature]]
                bad = W.points(spark, SF_DIR, feature, max(n, 20))
                if best:
                    near = index.knn(multi_object(feature, [bad[0]], M.L2SQ, k=n)).select("object_id").limit(n)
                    bad = [r[0] for r in index.vectors.join(F.broadcast(near), "object_id").select(f"v_{feature}").limit(n).collect()]
                known[feature, n, best] = bad[:n]
            return known[feature, n, best]

        def query(feature: str, n: int, best: bool = False):
            return multi_object(feature, refs(feature, n, best), M.L2SQ, k=15)

        # Against the number of reference objects, best and bad case, with and without bound tables
        for feature in ("e45", "ord9"):
            index = built[where[feature]]
            for n in (1, 2, 5, 20, 100):
                for best in (False, True):
                    q, tag = query(feature, n, best), f"{feature}_{'best' if best else 'bad'}_n{n}"
                    timed(f"knn_{tag}", lambda: index.knn(q).collect())
                    measures[f"candidates_{tag}"] = index.candidates(q).count()
                if n in (5, 20, 100):
                    timed(f"knn_{feature}_bad_n{n}_no_tables", lambda: index.knn(query(feature, n), strategy="plain").collect(), 1)
        measures["objects"] = {f: built[w].vectors.count() for f, w in (("ord9", "ord"), ("line4", "line"), ("e45", "emb"))}
        # Growth with the number of objects, as jittered copies under the same lines; K13: with cores
        grid = built["ord"].grids["ord9"]
        largest = None
        for copies in COPIES:
            if clock.late(f"objects_x{copies}"):
                continue
            path = f"{home}/ord_x{copies}"
            start = time.perf_counter()
            # shares of a slice's width; codes and cells follow the moved values
            wide = [float(x) for x in (grid.high.max(1) - grid.low.min(1)) / 512]
            many = built["ord"].vectors.select("object_id", F.col("v_ord9").alias("v"), F.explode(F.sequence(F.lit(0), F.lit(copies - 1))).alias("c"))
            noise = lambda x, j: x + F.get(F.array(*map(F.lit, wide)), j) * ((F.xxhash64("object_id", "c", j) % 1000) / 1000)
            moved = many.select((F.col("object_id") * copies + F.col("c")).alias("object_id"), F.when(F.col("c") == 0, F.col("v")).otherwise(F.transform("v", noise)).alias("v_ord9")).persist()
            from cellbound.operators.grid import Grid, tighten

            lines = grid.lines.copy()
            lines[:, 0], lines[:, -1] = lines[:, 0] - wide, lines[:, -1] + wide
            cells = tighten(moved, Grid.of_lines(lines), "v_ord9")
            store.write_index(CellBoundIndex(encode(moved, cells, "v_ord9", "c_ord9"), {"ord9": cells}), path, 4 * int(CPUS))
            moved.unpersist()
            clock.seconds[f"build_ord_x{copies}"] = round(time.perf_counter() - start, 3)
            big = store.read_index(spark, path)
            for m in (1, 5, 20):
                q = query("ord9", m)
                timed(f"many_x{copies}_codes_n{m}", lambda: big.knn(q).collect(), 2)
                timed(f"many_x{copies}_scan_n{m}", lambda: scan_knn(big.vectors, q).collect(), 1)
                factors[f"scan_ord9_x{copies}_n{m}"] = round(clock.seconds[f"many_x{copies}_scan_n{m}"] / clock.seconds[f"many_x{copies}_codes_n{m}"], 2)
                measures[f"candidates_ord9_x{copies}_n{m}"] = big.candidates(q).count()
                if m == 5 and copies == COPIES[0]:
                    measures[f"a0_ord9_x{copies}_n{m}"] = timed(f"many_x{copies}_a0_n{m}", lambda: ranked.a0(big.vectors, q)[1].first().asDict(), 0)
                    factors[f"a0_ord9_x{copies}_n{m}"] = round(clock.seconds[f"many_x{copies}_a0_n{m}"] / clock.seconds[f"many_x{copies}_codes_n{m}"], 2)
            measures["objects"][f"ord9_x{copies}"] = big.vectors.count()
            largest = path
        # n = 5, every data set, best and bad case, every baseline
        trees = {}
        for feature in ("e9", "e30", "e45", "e64", "ord9"):
            trees[feature] = {k: leaves.LeafIndex.build(extract(feature, spark, SF_DIR), feature, k) for k in ("box", "ball", "box_ball")}
            first = trees[feature]["box"].persist()
            first.members.count(), first.regions.count()
            for k in ("ball", "box_ball"):
                trees[feature][k].members, trees[feature][k].regions = first.members, first.regions
            index = built[where[feature]]
            vectors = index.vectors
            if clock.late(f"baselines_{feature}"):
                continue
            for best in (False, True):
                q, tag = query(feature, 5, best), f"{feature}_{'best' if best else 'bad'}_n5"
                if f"knn_{tag}" not in clock.seconds:
                    timed(f"knn_{tag}", lambda: index.knn(q).collect(), 1)
                others = {"scan": lambda: scan_knn(vectors, q).collect(), "a0": lambda: ranked.a0(vectors, q)[1].first().asDict()}
                for k, tree in trees[feature].items():
                    others[f"leaf_{k}"] = lambda tree=tree: (lambda r: (len(r[0].collect()), r[1])[1])(tree.knn(q))
                others["leaf_box_ball_abort"] = lambda: (lambda r: (len(r[0].collect()), r[1])[1])(trees[feature]["box_ball"].knn(q, abort=True))
                for name, f in others.items():
                    found = timed(f"{name}_{tag}", f, 1 if name in ("scan", "a0") or feature == "ord9" else 0)
                    factors[f"{name}_{tag}"] = round(clock.seconds[f"{name}_{tag}"] / clock.seconds[f"knn_{tag}"], 2)
                    if name == "a0":
                        measures[f"a0_{tag}"] = found
                    elif name.startswith("leaf"):
                        measures[f"{name}_{tag}"] = {"pages": found, "of": first.regions.count()}
        # the rank-merging and tree baselines against n
        if not clock.late("baselines_by_n"):
            for feature, ns in (("e45", (1, 2, 20, 100)), ("ord9", (1, 2, 20))):
                vectors = built[where[feature]].vectors
                for n in ns:
                    q, tag = query(feature, n), f"{feature}_bad_n{n}"
                    timed(f"scan_{tag}", lambda: scan_knn(vectors, q).collect(), 1)
                    measures[f"a0_{tag}"] = timed(f"a0_{tag}", lambda: ranked.a0(vectors, q)[1].first().asDict(), 0 if n > 5 else 1)
                    pages = timed(f"leaf_box_ball_{tag}", lambda: (lambda r: (len(r[0].collect()), r[1])[1])(trees[feature]["box_ball"].knn(q)), 0 if n > 5 else 1)
                    measures[f"leaf_box_ball_{tag}"] = pages
                    for b in ("scan", "a0", "leaf_box_ball"):
                        factors[f"{b}_{tag}"] = round(clock.seconds[f"{b}_{tag}"] / clock.seconds[f"knn_{tag}"], 2)
            measures["a0_indexed_e45_bad_n2"] = timed("a0_indexed_e45_bad_n2", lambda: (lambda r: (r[0].collect(), r[1])[1])(ranked.indexed(built["emb"], query("e45", 2))), 0)
        for x in trees.values():
            x["box"].unpersist()
        # Two features, one object: fused file, codes of each feature, rank merging; all pairs
        emb = built["emb"]
        if not clock.late("two_features"):
            for a, b in (("e9", "e30"), ("e9", "e45"), ("e30", "e64"), ("e45", "e64")):
                q = W.pair_query(spark, SF_DIR, a, b, metric=M.L2SQ)
                timed(f"knn_{a}_{b}_onthefly", lambda: emb.knn(q).collect(), 2)
                joint = CellBoundIndex.build({"fused": emb.vectors.select("object_id", F.concat(f"v_{a}", f"v_{b}").alias("vec"))})
                store.write_index(joint, f"{home}/fused_{a}_{b}", int(CPUS))
                fused = store.read_index(spark, f"{home}/fused_{a}_{b}")
                ts = q.objects[0].terms
                one = FeatureTerm("fused", tuple(x for t in ts for x in t.point), M.L2SQ, dim_weights=tuple(0.5 / t.norm.scale for t in ts for _ in t.point), norm=Normaliser(sum(0.5 * t.norm.shift / t.norm.scale for t in ts), 1.0))
                timed(f"knn_{a}_{b}_fused", lambda: fused.knn(ComplexQuery((RefObject((one,)),), k=15)).collect(), 2)
                timed(f"a0_{a}_{b}", lambda: ranked.a0(emb.vectors, q)[1].collect(), 1)
        # Two features and n objects, best and bad case, fully optimised, not, and with a scan for every term
        if not clock.late("two_features_by_n"):
            for n in (1, 5, 20, 100):
                q = W.pair_query(spark, SF_DIR, "e30", "e9", n, AVG, AVG, M.L2SQ)
                timed(f"knn_e30_e9_n{n}", lambda: emb.knn(q).collect())
                if n > 1:
                    timed(f"knn_e30_e9_n{n}_no_optimisation", lambda: emb.knn(q, optimise=False).collect(), 1)
                if n == 5:
                    timed("knn_e30_e9_n5_no_shared_scan", lambda: emb.knn_unshared(q).collect(), 1)
            near = emb.knn(W.pair_query(spark, SF_DIR, "e30", "e9", 1, AVG, AVG, M.L2SQ, 20)).select("object_id").limit(20)
            rows = emb.vectors.join(F.broadcast(near), "object_id").select("v_e30", "v_e9").collect()
            best = ComplexQuery(tuple(RefObject((FeatureTerm("e30", tuple(r[0]), M.L2SQ, norm=W._NORMS["e30"]), FeatureTerm("e9", tuple(r[1]), M.L2SQ, norm=W._NORMS["e9"]))) for r in rows), AVG, 15)
            timed("knn_e30_e9_best_n20", lambda: emb.knn(best).collect())
            mixed = W.pair_query(spark, SF_DIR, "e64", "e9", 5, AVG, AND)
            timed("knn_e64_e9_n5_mixed", lambda: emb.knn(mixed).collect(), 1)
        # The nearest of all lines
        one = multi_object("line4", W.points(spark, SF_DIR, "line4", 1), M.L2SQ, k=1)
        timed("knn_line4_k1", lambda: built["line"].knn(one).collect())
        measures["inspected_line4_k1"] = built["line"].candidates(one).count()
        # a batch of 20 queries in one scan
        batch = {i + 1: multi_object("ord9", [p], M.L2SQ, k=15) for i, p in enumerate(W.points(spark, SF_DIR, "ord9", 20))}
        timed("batch_ord9_20", lambda: built["ord"].knn_batch(batch).collect(), 1)
        measures["io_ord9"] = io_model(measures["objects"]["ord9"], 9, 8, measures["candidates_ord9_bad_n5"])
        points = json.dumps(refs("ord9", 5, False))
        spark.stop()
        if largest and not clock.late("cores"):
            for cpus in ("1", "2", "4", CPUS):
                got = subprocess.run([sys.executable, os.path.abspath(__file__), "--cores", largest, points, cpus], capture_output=True, text=True)
                if got.returncode == 0:
                    measures[f"seconds_phase1_largest_{cpus}_cores"] = json.loads(got.stdout.splitlines()[-1])
    finally:
        shutil.rmtree(home, ignore_errors=True)
    headline = [v for k, v in clock.seconds.items() if k.startswith("knn_") and "no_" not in k and "best_n20" not in k]
    print(json.dumps({"metric": "sum of median seconds of the indexed k-NN workloads", "value": round(sum(headline), 3), "unit": "sec", "queries": clock.seconds, "cold": clock.cold, "cpu": clock.cpu, "factors": factors, "measures": measures, "skipped": clock.skipped, "sf": SF_DIR.rsplit("sf", 1)[-1]}))


if __name__ == "__main__":
    if sys.argv[1:2] == ["--cores"]:
        on_fewer_cores(*sys.argv[2:5])
    else:
        main()
