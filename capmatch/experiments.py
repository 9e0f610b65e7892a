"""The experiments, re-expressed on the given tables; each prints JSON lines.

    python -m capmatch.experiments e1 e3 --dir /root/testdata/sf0.01 --requests 100 --runs 10

Defaults are small; ``--requests``, ``--runs`` and ``--sizes`` widen them to the published 100, 10 and 3-10. A setting
that outlives ``--budget`` has its jobs cancelled and is reported as not finished (``dnf_after`` requests).
"""

from __future__ import annotations

import argparse
import json
import random
import statistics
from collections.abc import Iterator, Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import graphs, labels, metrics
from . import workloads as w
from .baselines import backtrack, tree
from .graphs import CapacityGraph
from .operators import cells, joins, match, mine, search, update
from .plans import analytic, canon
from .plans.canon import EDGE, PATH2, PATH3, STAR3, TRIANGLE
from .plans.model import RequestGraph
from .sources.storage import durable, scratch_path

#: Shapes of up to three edges on the lattice, of up to two on the heavy-tailed graph.
RICH = {"lattice": (EDGE, PATH2, TRIANGLE, STAR3, PATH3), "supply": (EDGE, PATH2)}
#: Beta parameters of cpu labels (fixed values of the published label model).
BETA = (7.91, 7.03)


def sample_requests(size: int, count: int, seed: int = 1, least: float = 0.0) -> list[RequestGraph]:
    """Connected request graphs of ``size`` edges drawn from all shapes of that size (grown at random beyond seven edges,
    where all shapes are many), with needs uniform between ``least`` and 1."""
    rng, out = random.Random(seed * 1000 + size), []
    names = "abcdefghijklmnop"
    for _ in range(count):
        edges = set(rng.choice(canon.shapes_of(size)).edges) if size <= 7 else _grown(rng, size)
        n = max(max(e) for e in edges) + 1
        out.append(RequestGraph.of({names[i]: least + (1 - least) * rng.randrange(10**6) / 10**6 for i in range(n)}, [(names[u], names[v]) for u, v in edges]))
    return out


def _grown(rng: random.Random, size: int) -> set[tuple[int, int]]:
    edges, n = {(0, 1)}, 2
    while len(edges) < size:
        u = rng.randrange(n)
        v = n if rng.random() < 0.7 else rng.randrange(n)
        if u != v and (min(u, v), max(u, v)) not in edges:
            edges.add((min(u, v), max(u, v)))
            n = max(n, v + 1)
    return edges


def count(df: DataFrame) -> int:
    return df.count()


class Runner:
    def __init__(self, spark: SparkSession, sf_dir: str, requests: int, runs: int, sizes: Sequence[int], budget: float):
        self.spark, self.dir, self.n, self.runs, self.sizes, self.budget = spark, sf_dir, requests, runs, tuple(sizes), budget

    def _average(self, requests, run) -> dict:
        """Average seconds over requests and runs, or DNF when the budget of the setting is spent."""
        times = []
        for q in [q for _ in range(self.runs) for q in requests]:
            left = self.budget - sum(times)
            done = metrics.within(self.spark, left, lambda q=q: run(q)) if left > 0 else None
            if done is None:
                return {"dnf_after": len(times)}
            times.append(done[0])
        return {"seconds": round(statistics.mean(times), 3)}

    def _indexes(self, name: str, density: int = 25) -> w.Indexes:
        return w.Indexes(self.spark, self.dir, name, RICH[name], density)

    def e1(self) -> Iterator[dict]:
        """Comparison cost ratio by request size and density."""
        for name in RICH:
            for density in (5, 15, 25):
                ix = self._indexes(name, density)
                for size in self.sizes:
                    total = {"scan": 0, "plain": 0, "skip": 0}
                    for q in sample_requests(size, self.n):
                        for k, v in metrics.comparisons(ix, q).items():
                            total[k] += v
                    yield {"graph": name, "density": density, "size": size, **total, "to_plain": round(metrics.ratio(total), 4), "to_scan": round(metrics.ratio(total, "scan"), 4), "model_to_plain": round(analytic.ratio_plain(4 if name == "lattice" else 3, density), 4)}

    def e2(self) -> Iterator[dict]:
        """Filtering time: candidate counts of all fragments of a request by cells, plain cells, scan and tree."""
        for name in RICH:
            ix = self._indexes(name)
            for shape in RICH[name]:
                ix[shape], w.stored_tree(self.spark, self.dir, name, shape, "rect", 25)
            for size in self.sizes:
                for check in ("skip", "plain", "scan"):
                    yield {"graph": name, "size": size, "method": check, **self._average(sample_requests(size, self.n), lambda q, check=check: search.sizes(ix, q, match.request_fragments(q, ix), check=check))}
                yield {"graph": name, "size": size, "method": "tree", **self._average(sample_requests(size, self.n), lambda q: self._tree_filter(name, ix, q))}

    def _tree_filter(self, name: str, ix: w.Indexes, q: RequestGraph) -> None:
        parts = None
        for f in match.request_fragments(q, ix):
            rows, box = w.stored_tree(self.spark, self.dir, name, f.shape, "rect", 25)
            for names in f.orientations():
                got = tree.probe(rows, ix[f.shape], search.needs_of(ix[f.shape], q, names), box).select(F.lit(f.name).alias("f"))
                parts = got if parts is None else parts.unionByName(got)
        parts.groupBy("f").count().collect()

    def _methods(self, name: str, r: int, which: Sequence[str]):
        ix, g = self._indexes(name), w.graph(self.spark, self.dir, name)
        runs = {check: lambda q, check=check: match.match(ix, q, r=r, order="any", check=check).collect() for check in ("skip", "plain", "scan")}
        runs["backtrack"] = lambda q: backtrack.levelwise(g, q, r, "any").collect()
        runs["plain_join"] = lambda q: match.match(ix, q, r=r, order="any", join="plain").collect()
        return {k: runs[k] for k in which}

    def e3(self, r: int = 100, which=("skip", "plain", "scan", "backtrack", "plain_join"), names=("lattice", "supply")) -> Iterator[dict]:
        """Query time by size: cells, plain cells, scan, backtrack, plain join."""
        for name in names:
            for size in self.sizes:
                for method, run in self._methods(name, r, which).items():
                    yield {"graph": name, "size": size, "r": r, "method": method, **self._average(sample_requests(size, self.n), run)}

    def e4(self) -> Iterator[dict]:
        """Few results: r of 5 and 10."""
        for r in (5, 10):
            yield from self.e3(r, ("skip", "backtrack", "plain_join"), ("lattice",))

    def e5(self) -> Iterator[dict]:
        """Join time, its number of joins, by size and by richness of the indexed shapes: candidates are written first."""
        for shapes in ((EDGE,), (EDGE, PATH2, TRIANGLE), RICH["lattice"]):
            ix = w.Indexes(self.spark, self.dir, "lattice", shapes, 25)
            for size in [s for s in self.sizes if s > 3]:
                times, n = [], []
                for q in sample_requests(size, self.n, least=0.5):
                    plan = match.Plan(ix, q)
                    if plan.direct or plan.empty:
                        continue
                    sets = {f: durable(search.candidates(ix[f.shape], q, f), "candidates") for f in plan.order}
                    done = metrics.within(self.spark, self.budget, lambda: joins.execute(plan.order, sets).limit(100).collect())
                    n.append(len(plan.order) - 1)
                    if done is not None:
                        times.append(done[0])
                yield {"shapes": len(shapes), "size": size, "joins": statistics.mean(n) if n else 0, "join_seconds": round(statistics.mean(times), 3) if times else None, "dnf": len(n) - len(times)}

    def e6(self) -> Iterator[dict]:
        """Mining, construction and size by graph and density (with e7); the tree's beside them."""
        for name, shapes in RICH.items():
            g = w.graph(self.spark, self.dir, name)
            for shape in shapes:
                mined, frags = metrics.timed(lambda: durable(mine.fragments(g, shape), "mined"))
                for density in (5, 15, 25):
                    path = scratch_path(self.spark, "e6")
                    built, ix = metrics.timed(lambda: cells.build(g, shape, density, frags=frags))
                    saved, _ = metrics.timed(lambda: ix.save(path))
                    yield {"graph": name, "shape": canon.NAMES[shape], "density": density, "fragments": count(frags), "mine_s": round(mined, 2), "build_s": round(built + saved, 2), "mb": round(metrics.index_bytes(self.spark, path) / 1e6, 2)}
                path, ix = scratch_path(self.spark, "tree"), w.index(self.spark, self.dir, name, shape, 25)
                tree_s, _ = metrics.timed(lambda: tree.median_tree(ix).rows.write.parquet(path))
                yield {"graph": name, "shape": canon.NAMES[shape], "tree_s": round(tree_s, 2), "tree_mb": round(metrics.index_bytes(self.spark, path) / 1e6, 2)}

    e7 = e6

    def _update(self, ix, g: CapacityGraph, batch: DataFrame, label: str, grown: tree.MedianTree) -> dict:
        """Locating and committing of a batch, by cells (delta) and by the tree (delete and insert of every touched row)."""
        newest = durable(update.newest(batch), "batch")
        touched_s, rows = metrics.timed(lambda: durable(update.recelled(ix, update.touched(ix, newest, label)), "touched"))
        commit_s, _ = metrics.timed(lambda: update.merged(ix, rows))
        tree_s, _ = metrics.timed(lambda: grown.updated(rows))
        s = update.summary(update._changes(ix, rows)).first().asDict()
        return {"touched_s": round(touched_s, 2), "commit_s": round(commit_s, 2), "tree_s": round(tree_s, 2), **s, "stay_share": round(s["n_stay"] / max(1, s["n_updates"]), 3), "tree_ops": 2 * s["n_updates"]}

    def _shares(self, g: CapacityGraph, percent: int, label: str = "cpu") -> DataFrame:
        drawn = labels.beta_sample(CapacityGraph(labels.pick_nodes(g.nodes, percent), g.edges), *BETA, 3, "value").nodes
        return drawn.select("id", "value", F.lit("2024-01-01").alias("ts"), F.col("id").alias("seq"))

    def e8(self) -> Iterator[dict]:
        """Update time and moves by share of updated nodes and density: event windows and exact shares (with e9)."""
        trace = graphs.label_trace(self.spark, self.dir)
        for density in (5, 15, 25):
            g, ix = w.memory_graph(self.spark, self.dir), w.memory_index(self.spark, self.dir, density)
            grown = tree.median_tree(ix)
            for hours in (12, 24, 48, 72):
                at = F.col("ts")
                batch = trace.where((at >= F.lit("2024-01-11").cast("timestamp_ntz")) & (at < F.lit("2024-01-11").cast("timestamp_ntz") + F.make_interval(hours=F.lit(hours))))
                yield {"graph": "lattice", "trace": "events", "density": density, "hours": hours, **self._update(ix, g, batch, "mem", grown)}
            for name in RICH:
                g, ix = w.graph(self.spark, self.dir, name), w.index(self.spark, self.dir, name, PATH2, density)
                grown = tree.median_tree(ix)
                for percent in (10, 20, 30, 40, 50):
                    yield {"graph": name, "trace": "drawn", "density": density, "percent": percent, **self._update(ix, g, self._shares(g, percent), "cpu", grown)}

    def e9(self) -> Iterator[dict]:
        """Stay share by density on the event trace as it is, and smoothed over 5 and 20 updates of a node."""
        base, trace = graphs.lattice(self.spark, self.dir), graphs.label_trace(self.spark, self.dir)
        for rows in (1, 5, 20):
            smooth = trace if rows == 1 else labels.rolling(trace, rows=rows).join(trace.select("id", "seq", "ts"), ["id", "seq"]).select("id", F.col("mean").alias("value"), "ts", "seq")
            smooth = durable(smooth, "trace")
            day, at = "2024-01-21", F.col("ts")
            g = CapacityGraph(durable(graphs.with_memory(base.nodes, smooth.where(at < F.lit(day).cast("timestamp_ntz"))).select("id", "mem"), "nodes"), base.edges, ("mem",))
            batch = update.newest(smooth.where((at >= F.lit(day).cast("timestamp_ntz")) & (at < F.lit("2024-01-22").cast("timestamp_ntz"))))
            for density in (5, 15, 25):
                s = update.summary(update.events(cells.build(g, PATH2, density), batch, "mem")).first().asDict()
                yield {"smoothed_over": rows, "density": density, **s, "stay_share": round(s["n_stay"] / max(1, s["n_updates"]), 3), "model_uniform": round(density**-3.0, 4)}

    def e10(self) -> Iterator[dict]:
        """Size sweep under beta labels: mining, building, size, updating 30 % of the nodes, requests of 7 edges with 100
        distinct results by cells, plain cells and scan (with e11, e12)."""
        n = graphs.lattice(self.spark, self.dir).nodes.count()
        for fifteenths in (5, 7, 9, 11, 13, 15):
            size = n * fifteenths // 15
            g = labels.beta_sample(graphs.lattice(self.spark, self.dir, least=size), *BETA, 1)
            g = CapacityGraph(durable(g.nodes, "nodes"), durable(g.edges, "edges"))
            out, ix = {"nodes": size}, {}
            for shape in (EDGE, PATH2):
                mined, frags = metrics.timed(lambda: durable(mine.fragments(g, shape), "mined"))
                path = scratch_path(self.spark, "e10")
                built, _ = metrics.timed(lambda: cells.build(g, shape, 25, frags=frags).save(path))
                ix[shape] = cells.CellIndex.load(self.spark, path)
                name = canon.NAMES[shape]
                out |= {f"{name}_fragments": count(frags), f"{name}_mine_s": round(mined, 2), f"{name}_build_s": round(built, 2), f"{name}_mb": round(metrics.index_bytes(self.spark, path) / 1e6, 2)}
            out |= {f"update_{k}": v for k, v in self._update(ix[PATH2], g, self._shares(g, 30), "cpu", tree.median_tree(ix[PATH2])).items()}
            for check in ("skip", "plain", "scan"):
                asked = self._average(sample_requests(7, self.n, least=0.2), lambda q, check=check: match.match(ix, q, r=100, order="any", distinct=True, check=check).collect())
                out |= {f"query_{check}_{k}": v for k, v in asked.items()}
            yield out

    e11 = e12 = e10

    def e13(self) -> Iterator[dict]:
        """Beta labels: parameters fitted to the given tables, and recovered from what is drawn with the published ones."""
        for name, df, x in (("cpu", graphs.lattice(self.spark, self.dir).nodes, F.col("cpu")), ("mem", graphs.label_trace(self.spark, self.dir), F.col("value"))):
            yield {"labels": name, **{k: round(v, 4) for k, v in labels.beta_fit(df, x).first().asDict().items()}}
        for a, b in (BETA, (2.42, 2.73)):
            g = labels.beta_sample(graphs.lattice(self.spark, self.dir), a, b, 1)
            yield {"drawn": [a, b], **{k: round(v, 4) for k, v in labels.beta_fit(g.nodes, F.col("cpu")).first().asDict().items()}}

    def e14(self) -> Iterator[dict]:
        """Direct answers of indexed shapes against joining smaller ones."""
        for direct in (True, False):
            run = lambda: w.matching("triangle", direct=direct)(self.spark, self.dir).count()  # noqa: B023, E731
            run()
            seconds, n = metrics.timed(run)
            yield {"direct": direct, "seconds": round(seconds, 3), "rows": n}

    def e15(self) -> Iterator[dict]:
        """The nested-loop join of two candidate sets under a budget, against the keyed one."""
        for name in ("path4", "star3"):
            ix, q = w.Indexes(self.spark, self.dir, "lattice"), w.REQUESTS[name].request
            plan = match.Plan(ix, q)
            for method in ("keyed", "plain"):
                done = metrics.within(self.spark, self.budget, lambda method=method: match.match(ix, q, join=method).count())
                yield {"request": name, "pairs": plan.sizes[plan.order[0]] * plan.sizes[plan.order[1]], "join": method, "seconds": round(done[0], 2) if done else "dnf", "rows": done[1] if done else None}

    def e16(self) -> Iterator[dict]:
        """The worked numbers of the cost model."""
        yield {"partial_cells": analytic.partial_cells(4, 10), "plain": analytic.expected_plain(4, 10, 1e7), "skip": analytic.expected_skip(4, 10, 1e7), "all_720": 720 * analytic.expected_plain(4, 10, 1e7)}

    def e17(self) -> Iterator[dict]:
        """Mixed load: a day's updates (delta, committed), then requests, for several days."""
        ix, g = w.memory_index(self.spark, self.dir, 5), w.memory_graph(self.spark, self.dir)
        trace = graphs.label_trace(self.spark, self.dir)
        for day in (11, 12, 13):
            batch = trace.where(F.dayofmonth("ts") == day)
            u, ix = metrics.timed(lambda: update.apply(ix, batch, "mem", "delta", g).index)
            asked = [RequestGraph.of({"a": 0.9, "b": 0.9 + k / 100, "c": 0.95}, "ca cb", "mem") for k in range(5)]
            q, n = metrics.timed(lambda: [match.match({PATH2: ix}, r, r=100, order="any").count() for r in asked])
            yield {"day": day, "update_s": round(u, 2), "requests_per_s": round(len(asked) / q, 2), "rows": sum(n)}


def main() -> None:
    p = argparse.ArgumentParser()
    p.add_argument("which", nargs="+")
    p.add_argument("--dir", default="/root/testdata/sf0.01")
    p.add_argument("--requests", type=int, default=3)
    p.add_argument("--runs", type=int, default=1)
    p.add_argument("--sizes", type=lambda x: [int(s) for s in x.split(",")], default=list(range(3, 11)))
    p.add_argument("--budget", type=float, default=120, help="seconds for all requests of one setting; beyond it its jobs are cancelled and it counts as not finished")
    a = p.parse_args()
    spark = SparkSession.builder.master("local[8]").config("spark.sql.shuffle.partitions", "8").config("spark.driver.memory", "12g").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    spark.sparkContext.setLogLevel("OFF")
    run = Runner(spark, a.dir, a.requests, a.runs, a.sizes, a.budget)
    for name in a.which:
        for row in getattr(run, name)():
            print(json.dumps({"experiment": name, **row}), flush=True)


if __name__ == "__main__":
    main()
