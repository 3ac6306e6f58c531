"""Times the methods at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

All methods run on one engine (``whole``: a graph in one task), so that they differ in method
only; other engines, numbers of tasks, batches and graphs of the size of published ones come
after.  Every figure is the median of up to nine runs, fewer where they take long; a method
that is not done within its limit has none."""

from __future__ import annotations

import json
import os
import statistics
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

HEADLINE = ("order_supp", "part_supp", "event_road", "part_grid", "page_links", "geo_tree", "cust_order", "rmat_keys")
COMPARED = ("page_links", "geo_tree", "part_grid", "event_paths", "near_dup")
ABLATED = ("page_links", "part_grid", "event_road", "rmat_keys")
RUNS, RUN_SECONDS, LIMIT = 9, 5.0, 20.0


def main() -> None:
    from corespan.graph import build_graph
    from corespan.operators.diameter import eccentricities, exact_diameter
    from corespan.plans.queries import VARIANTS
    from corespan.session import get_spark
    from corespan.sources import generated
    from corespan.sources.builders import load

    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = get_spark("bench", f"local[{cpus}]", int(cpus), spark__driver__memory="12g", spark__ui__enabled="false", spark__ui__showConsoleProgress="false")
    spark.sparkContext.setLogLevel("ERROR")
    end = time.perf_counter() + float(os.environ.get("BENCH_SECONDS", "420"))
    graphs: dict = {}

    def graph(name: str):
        if name not in graphs:
            graphs[name] = g = load(spark, sf_dir, name)
            g.half_edges.count()  # what is timed finds the graph in memory
        return graphs[name]

    def median(fn, runs: int = RUNS):
        """(median seconds, what the last run gave); None past the limit or the bench's end."""
        took, out = [], None
        while len(took) < runs and sum(took) < RUN_SECONDS and time.perf_counter() < end:
            began = time.perf_counter()
            out = fn()
            took.append(time.perf_counter() - began)
            if took[-1] > LIMIT:
                return None, out
        return (round(statistics.median(took), 3) if took else None), out

    exact_diameter(graph("geo_tree"), engine="whole")  # the first run also compiles
    seconds, rates, facts = {}, {}, {}
    for name in HEADLINE:
        graph(name)
        took, got = median(lambda name=name: exact_diameter(graph(name), engine="whole")[1])
        if took:
            seconds[f"exact_diameter_{name}"] = took
            rates[name] = round(graph(name).n / took, 1)
            facts[name] = {"n": graph(name).n, "m": graph(name).m, "diameter": got.bound, "traversals": got.traversals}
    methods, traversals = {}, {}
    for name in COMPARED:
        graph(name)
        for method in ("core_first", "fringe_descent", "upper_bound_sweep", "interval_bounds", "bound_balls_only"):
            took, got = median(lambda name=name, method=method: exact_diameter(graph(name), engine="whole", method=method)[1], 3)
            if took:
                methods.setdefault(name, {})[method] = took
                traversals.setdefault(name, {})[method] = got.traversals
    ablation = {}
    for name in ABLATED:
        graph(name)
        for variant in ("core_first", "no_core_ball", "no_bound_ball", "first_id", "no_chains", "serial"):
            took, got = median(lambda name=name, variant=variant: exact_diameter(graph(name), engine="whole", **VARIANTS[variant])[1], 3)
            if took:
                ablation.setdefault(name, {})[variant] = {"vertices_per_second": round(graph(name).n / took, 1), "traversals": got.traversals}
    # graphs of published kinds and sizes
    scale = {}
    for name, edges in {"grid_500": generated.lattice(spark, 500, 500)}.items():
        if time.perf_counter() < end:
            g = build_graph(edges, name)
            g.half_edges.count()
            took, got = median(lambda g=g: exact_diameter(g, engine="whole")[1], 3)
            scale[name] = {"n": g.n, "m": g.m, "seconds": took, "vertices_per_second": round(g.n / took, 1) if took else None, "diameter": got and got.bound, "traversals": got and got.traversals}
            g.release()
    # tasks: all eccentricities of one graph, its roots dealt out over so many
    lanes = {}
    for k in (1, 2, 4, 8):
        took, _ = median(lambda k=k: eccentricities(graph("part_grid"), engine="local", lanes=k).count(), 1)
        if took:
            lanes[str(k)] = took
    engines = {}
    for name, engine in (("page_links", "local"), ("page_links", "frame"), ("geo_tree", "frame"), ("part_grid", "block")):
        took, got = median(lambda name=name, engine=engine: exact_diameter(graph(name), engine=engine)[1], 1)
        if took:
            engines[f"{name}_{engine}"] = {"seconds": took, "supersteps": got.supersteps, "traversals": got.traversals, "stages": {k: round(v, 2) for k, v in got.stages.items()}}
    batches = {}
    for k in (1, 4, 16, 64):
        took, got = median(lambda k=k: exact_diameter(graph("event_road"), engine="whole", batch=k)[1], 3)
        if took:
            batches[str(k)] = {"seconds": took, "traversals": got.traversals}
    print(json.dumps({
        "metric": "sum of headline seconds", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "vertices_per_second": rates,
        "geo_mean_vps": round(statistics.geometric_mean(rates.values()), 1) if rates else None, "runs": facts, "methods": methods, "method_traversals": traversals, "ablation": ablation,
        "published_sizes": scale, "tasks": lanes, "engines": engines, "batches": batches, "sf": os.path.basename(sf_dir.rstrip("/")),
    }))


if __name__ == "__main__":
    main()
