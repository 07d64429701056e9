"""Runs the experiment workloads and writes their tables: python -m closegroups.experiments SF_DIR [times] [FILE].

Time against m for several vocabulary sizes (W1), against data size (W2), against keywords a point (W3), against
axes (W4), and on skewed classes (W5); for each, the multiway join, the tree and the grid over the same queries, with what
each reads, what the tree's tests drop, and what its index costs.  A search's time leaves out the build of the index.
"""

from __future__ import annotations

import sys

from pyspark.sql import SparkSession

from closegroups.measures import data_touched, index_size, pruning_power, response_time
from closegroups.model import GroupQuery
from closegroups.operators import baselines, grid, tree
from closegroups.plans.index import build_index
from closegroups.sources.views import class_ranges, postings

TOP = [c for c, _, _ in class_ranges()]
METHODS = ("join", "tree", "grid")


def workloads() -> list[tuple[str, str, list[tuple]]]:
    """(name, view, queries)."""
    first = lambda *ms: [tuple(range(1, m + 1)) for m in ms]
    out = [(f"W1 TK={tk}", f"li{tk}", first(3, 5, 7)) for tk in (50, 100, 200, 400)]
    out += [("W2 events", "ev", first(3, 5, 7, 8)), ("W2 lines", "li4_2", first(3, 5, 7, 8))]
    out += [(f"W3 KD={kd}", f"ev_kd{kd}", [(10, 13, 16), (1, 2, 3, 4, 5)]) for kd in (1, 3, 6)]
    out += [(f"W4 DM={d}", f"li4_{d}", first(3, 5)) for d in (2, 3, 4)]
    out += [("W5 classes", "ord", [tuple(TOP[:m][::-1]) for m in (2, 4, 6, 8)])]
    return out


def compare(spark: SparkSession, sf_dir: str, view: str, terms: tuple, times: int = 2, index=None) -> dict:
    """Mean seconds, megabytes read and shuffled by method, the diameter, and what the tree's tests dropped."""
    own, query = postings(spark, sf_dir, view), GroupQuery(terms)
    index = index or build_index(own, 30, 4096)
    stats, answers, out = tree.SearchStats(), {}, {}

    def run(name: str):
        if name == "join":
            return baselines.multiway(own, query)
        return tree.search(index, {0: query}, stats=stats) if name == "tree" else grid.closest_group(own, query)

    def noted(name: str):
        found = run(name)
        answers[name] = [(r.d, tuple(r.ids)) for r in found.collect()]
        return found

    for name in METHODS:
        touched = data_touched(spark, lambda name=name: noted(name))
        pruned = pruning_power(stats) if name == "tree" else None  # of one search
        out |= {f"{name}_s": response_time(lambda name=name: run(name), times, 0)["mean"], f"{name}_mb": (touched["input"] + touched["shuffle"]) / 1e6}
        if pruned:
            out |= {"sets": pruned["made"], "far": pruned["distance_share"], "unlike": pruned["keyword_share"], "subset": pruned["subset_share"], "summary_rows": sum(level["read"] for level in stats.levels) // (times + 1), "tuples": stats.tuples_read // (times + 1)}
    if len({str(a) for a in answers.values()}) != 1:
        raise AssertionError(f"methods differ on {view} {terms}: {answers}")
    return {"d": answers["grid"][0][0] if answers["grid"] else None, **out}


HEAD = "| workload | m | d | join s | tree s | grid s | join MB | tree MB | grid MB | sets made | dropped by distance | by keywords | by subsets | summary rows | tuples |"


def table_row(name: str, m: int, r: dict) -> str:
    cells = [name, m, r["d"], *(f"{r[f'{x}_s']:.2f}" for x in METHODS), *(f"{r[f'{x}_mb']:.2f}" for x in METHODS), r["sets"], *(f"{r[x]:.2f}" for x in ("far", "unlike", "subset")), r["summary_rows"], r["tuples"]]
    return "| " + " | ".join(map(str, cells)) + " |"


def main(sf_dir: str, times: int, file: str | None = None) -> None:
    spark = SparkSession.builder.config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    rows, builds = [HEAD, "|" + " --- |" * HEAD.count(" | ") + " --- |"], ["| workload | tuples | levels | node and keyword rows | build s | MB |", "| --- | --- | --- | --- | --- | --- |"]
    grid.closest_group(postings(spark, sf_dir, "ev"), GroupQuery((1, 2, 3))).collect()  # warms the session up
    for name, view, queries in workloads():
        index = build_index(postings(spark, sf_dir, view), 30, 4096)
        size = index_size(index)
        builds.append(f"| {name} | {size['tuples']} | {index.levels} | {sum(x['node_terms'] for x in size['levels'])} | {sum(size['seconds'].values()):.2f} | {sum(size['bytes'].values()) / 1e6:.2f} |")
        for terms in queries:
            rows.append(table_row(name, len(terms), compare(spark, sf_dir, view, terms, times, index)))
            print(rows[-1], flush=True)
    text = "\n".join(["Means of " + str(times) + " runs on " + spark.sparkContext.master + ", " + sf_dir.rstrip("/").rsplit("/", 1)[-1] + ".", "", *rows, "", "Index builds:", "", *builds, ""])
    if file:
        with open(file, "w") as f:
            f.write(text)
    else:
        print(text)


if __name__ == "__main__":
    main(sys.argv[1], int(sys.argv[2]) if len(sys.argv) > 2 else 2, sys.argv[3] if len(sys.argv) > 3 else None)
