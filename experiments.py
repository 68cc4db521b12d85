"""The sweeps of the experiments, one JSON line a point, resumable: points that the output file holds are not run again.

python experiments.py [PART...]; parts: sizes, floors, samples, allocation, explore. EXPERIMENTS_OUT names the output file,
EXPERIMENTS_S the seconds after which no further point begins; BENCH_SF_DIR and BENCH_CPUS as for bench.py.
"""

from __future__ import annotations

import json
import os
import shutil
import sys
import tempfile
import time
from dataclasses import replace
from pathlib import Path

from bench import LAYOUTS, Bench, session
from structpack.operators import gather, layout, measure
from structpack.sources import sampling
from structpack.workloads.core_queries import nodes_of, planned

OUT = Path(os.environ.get("EXPERIMENTS_OUT", "experiments.jsonl"))
SECONDS = float(os.environ.get("EXPERIMENTS_S", "36000"))
PSIS = (10, 50, 150, 250)
SOURCES = {"posts": ("post_feed", True), "api": ("api_feed", False), "api_mixed": ("api_feed", True), "star": ("shop_star", True)}


class Experiments(Bench):
    def __init__(self, spark, work: str):
        super().__init__(spark, work)
        self.done = {json.loads(x)["point"] for x in OUT.read_text().splitlines()} if OUT.exists() else set()
        self.until = time.perf_counter() + SECONDS

    def point(self, name: str, run) -> None:
        if name in self.done or time.perf_counter() > self.until:
            return
        with OUT.open("a") as f:
            f.write(json.dumps({"point": name} | run()) + "\n")

    def sizes(self, label: str) -> None:
        """Time, steps and bytes of all layouts over psi; the star's large psi also with a sample of each file's head."""
        df, path = self.source(*SOURCES[label]), f"{self.work}/x"
        for psi in PSIS:
            for name in LAYOUTS:
                if name != "plain" or psi == PSIS[0]:
                    self.point(f"sizes {label} {psi} {name}", lambda: self.one(df, name, path, layout.IngestConfig(psi=psi), 1))
        if label == "star":
            sampled = layout.IngestConfig(psi=250, sampler=sampling.head_per_file(5000))
            for name in ("even_sorted", "range_sorted", "tree", "tree_sorted"):
                self.point(f"sizes star_sampled 250 {name}", lambda: self.one(df, name, path, sampled, 1))

    def floors(self) -> None:
        """The floor of a split from 10 to 90 %: buckets, expected boundaries and bytes."""
        df, path = self.source(*SOURCES["posts"]), f"{self.work}/x"
        cat = gather.build(df, nodes_of(df), ndv=None)
        for psi in (50, 150, 250):
            for share in (0.1, 0.3, 0.5, 0.7, 0.9):
                self.point(f"floors planned {psi} {share}", lambda: dict(zip(("buckets", "dealt", "boundaries"), planned(cat, psi, share, value_term="leaves"))))
        for psi in (50, 150):
            for share in (0.1, 0.5, 0.9):
                for name in ("tree", "tree_sorted"):
                    self.point(f"floors {name} {psi} {share}", lambda: self.one(df, name, path, layout.IngestConfig(psi=psi, min_share=share), 1))

    def samples(self) -> None:
        """Heads of k rows a file against no sampling: time, its slope in k, and the change of size."""
        path, base = f"{self.work}/x", layout.IngestConfig(psi=50)
        self.source(*SOURCES["posts"]).repartition(16).write.mode("overwrite").parquet(f"{self.work}/sixteen")
        df = self.spark.read.parquet(f"{self.work}/sixteen")
        most = df.count() // 16

        def ingest(name: str, k: int | None) -> tuple[float, int]:
            m = self.one(df, name, path, replace(base, sampler=sampling.head_per_file(k) if k else None), 3)
            return m["seconds"], m["bytes"]

        def curve(name: str) -> dict:
            c = measure.sampling_curve(lambda k: ingest(name, k), [most * i // 26 for i in (2, 8, 14, 20, 26)])
            return {"curve": c, "seconds_per_1000_rows_a_file": measure.slope([(x["k"] / 1000, x["seconds"]) for x in c[1:]])}

        for name in ("tree", "tree_sorted"):
            self.point(f"samples {name}", lambda: curve(name))

    def written(self, label: str, psi: int, names) -> dict[str, str]:
        df = self.source(*SOURCES[label])
        return {n: layout.ingest(df, f"{self.work}/{label}-{psi}-{n}", n, layout.IngestConfig(psi=psi)).path for n in names}

    def allocations(self) -> None:
        """Rows to read for each attribute, tree layouts against the sorted ones, psi 150."""
        def run(label: str) -> dict:
            self.allocation(label, self.written(label, 150, ("even_sorted", "range_sorted", "tree", "tree_sorted")), ("tree", "tree_sorted"))
            return {k: v for k, v in self.measures.items() if k.startswith(f"{label}_allocation")}

        for label in ("posts", "api"):
            self.point(f"allocation {label} 150", lambda: run(label))

    def explores(self) -> None:
        def run(label: str) -> dict:
            self.explorer(label, SOURCES[label][0], self.written(label, 50, ("plain", "range_sorted", "even_sorted", "tree")), 5)
            return {k: v for k, v in (self.measures | self.queries).items() if label in k and ("explore" in k or "left" in k)}

        for label in ("posts", "api"):
            self.point(f"explore {label} 50", lambda: run(label))


def main(parts: list[str]) -> None:
    work = tempfile.mkdtemp(prefix="experiments_")
    spark = session()
    x = Experiments(spark, work)
    runs = {f"sizes:{s}": lambda s=s: x.sizes(s) for s in SOURCES} | {"floors": x.floors, "samples": x.samples, "allocation": x.allocations, "explore": x.explores}
    try:
        for name, run in runs.items():
            if not parts or name in parts or name.split(":")[0] in parts:
                run()
    finally:
        spark.stop()
        shutil.rmtree(work, ignore_errors=True)


if __name__ == "__main__":
    main(sys.argv[1:])
