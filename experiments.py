"""The experiments as tables: python experiments.py [folder of tables] [names...]

Prints one Markdown table per experiment. Sizes and parameters follow the workloads that
EXPERIMENT_QUERIES sets the number of queries of a set (20), EXPERIMENT_SIZES the numbers
of trajectories of the growth experiment.
"""

from __future__ import annotations

import os
import sys
import time


def table(title: str, rows: list[dict]) -> None:
    print(f"\n### {title}\n")
    if rows:
        print("| " + " | ".join(rows[0]) + " |\n|" + "---|" * len(rows[0]))
        for r in rows:
            print("| " + " | ".join(f"{v:.3f}" if isinstance(v, float) else str(v) for v in r.values()) + " |")
    sys.stdout.flush()


def main(args: list[str]) -> None:
    from wayrank import catalog, workloads
    from wayrank.operators import exact, grid, gridindex, measures, topk_grid, topk_tree, workload
    from wayrank.session import checkpointed, local_session
    from wayrank.sources import carriers

    sf_dir, only = (args or ["/root/testdata/sf0.01"])[0], set(args[1:])
    count = int(os.environ.get("EXPERIMENT_QUERIES", "20"))
    sizes = [int(n) for n in os.environ.get("EXPERIMENT_SIZES", "1000,2000,5000,10000").split(",")]
    spark = local_session(8, "12g")
    rows = lambda df: [r.asDict() for r in df.collect()]
    sets = {
        "walk_user": (lambda: catalog.weighted(spark, sf_dir), 5), "walk_supplier": (lambda: catalog.weighted(spark, sf_dir, "walk_supplier"), 5),
        "loggers": (lambda: workloads.loggers(spark, sf_dir), 7), "sparse": (lambda: workloads.sparse(spark, sf_dir), 7),
    }

    def effect_of_m() -> None:
        for name, (wp, h) in sets.items():
            table(f"Costs by number of places, {name}, k=5", rows(workloads.effect(wp(), ((1, 2, 3, 5, 7, 10), (5,)), h=h, count=count).orderBy("algorithm", "m")))

    def effect_of_k() -> None:
        for name, (wp, h) in sets.items():
            table(f"Costs by number of answers, {name}, m=3", rows(workloads.effect(wp(), ((3,), (1, 3, 5, 10)), h=h, count=count).orderBy("algorithm", "k")))

    def quality() -> None:
        for name, (wp, _) in sets.items():
            q = checkpointed(workload.stop_queries(wp(), count, 3))
            table(f"Quality by rank, {name}, m=3", rows(measures.mean_quality(measures.quality_both(wp(), q, 5)).orderBy("measure", "rank")))
            out = []
            for m in (1, 2, 3, 4, 5):
                both = measures.mean_quality(measures.quality_both(wp(), checkpointed(workload.stop_queries(wp(), count, m)), 1))
                out += [{"m": m, **r} for r in rows(both.orderBy("measure"))]
            table(f"Quality of the best answer by number of places, {name}", out)

    def methods(wp, q, ix, tree) -> dict:  # noqa: ANN001
        return {
            "exhaustive": lambda: exact.topk(wp, q, 5), "bulk": lambda: topk_grid.bulk(ix, q, 5), "grid_ta": lambda: topk_grid.ta(ix, q, 5), "grid_fa": lambda: topk_grid.fa(ix, q, 5),
            "tree_ta": lambda: topk_tree.ta(tree, wp, q, 5, index=ix), "tree_fa": lambda: topk_tree.fa(tree, wp, q, 5, index=ix),
        }

    def timed(title: str, wp, q, h: int) -> None:  # noqa: ANN001
        start = time.perf_counter()
        ix, tree = workloads.built(wp, q, h)
        built = time.perf_counter() - start
        got = {n: measures.timed(f, 1) for n, f in methods(wp, q, ix, tree).items()}
        table(title + f" (both indexes built in {built:.1f} s)", [{"method": n, "seconds": s, "times grid_ta": r} for (n, s), r in zip(got.items(), measures.ratios(got, "grid_ta").values(), strict=True)])

    def seconds() -> None:
        wp = catalog.weighted(spark, sf_dir)
        for n in (20, 1000):
            timed(f"Seconds for {n} queries, walk_user, m=3, k=5", wp, checkpointed(workload.stop_queries(wp, n, 3)), 5)

    def scalability() -> None:
        wp = catalog.weighted(spark, sf_dir)
        q = checkpointed(workload.stop_queries(wp, count, 3))
        for n in sizes:
            many = checkpointed(carriers.picked(wp, n))
            timed(f"Seconds for {count} queries on {n} trajectories, m=3, k=5", many, q, 6)

    def skew() -> None:
        table("Skewed and even data: points of cells and leaves", rows(workloads.skew_index_entries(spark, sf_dir)))
        table("Skewed and even data, searched by grid-TA", rows(workloads.skew_search(spark, sf_dir)))

    def index() -> None:
        out = []
        wp = catalog.weighted(spark, sf_dir)
        space = grid.space_of(wp, 500.0)
        for h in (3, 4, 5, 6):
            start = time.perf_counter()
            leaves = checkpointed(gridindex.descend(wp, space, h))
            lookup = checkpointed(gridindex.candidates(leaves, space, h))
            ix = gridindex.GridIndex(space, h, lookup, checkpointed(gridindex.ordered(lookup, wide=True)))
            out.append({"h": h, "leaves": leaves.count(), **rows(measures.index_size(ix))[0], "build_s": time.perf_counter() - start})
        table("Index size by height", out)

    for f in (effect_of_m, effect_of_k, quality, scalability, seconds, skew, index):
        if not only or f.__name__ in only:
            f()


if __name__ == "__main__":
    main(sys.argv[1:])
