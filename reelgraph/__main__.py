"""python -m reelgraph run SPEC.json --bind input=PATH ... --out FOLDER
python -m reelgraph query NAME DATA_FOLDER"""

from __future__ import annotations

import argparse
from pathlib import Path

from pyspark.sql import SparkSession


def main(args: list[str] | None = None) -> None:
    parser = argparse.ArgumentParser(prog="reelgraph")
    sub = parser.add_subparsers(dest="what", required=True)
    run = sub.add_parser("run", help="run a program over Parquet inputs")
    run.add_argument("spec")
    run.add_argument("--bind", action="append", default=[], metavar="INPUT=PATH")
    run.add_argument("--out", required=True)
    query = sub.add_parser("query", help="run a registered query and show its rows")
    query.add_argument("name")
    query.add_argument("data")
    a = parser.parse_args(args)
    spark = SparkSession.builder.appName("reelgraph").getOrCreate()
    if a.what == "query":
        from . import queries

        (queries.QUERIES | queries.WHOLE)[a.name](spark, a.data).show(50, False)
        return
    from .plans import spec as sp
    from .plans import stages  # noqa: F401  registers the built-in stages

    inputs = {name: spark.read.parquet(path) for name, _, path in (b.partition("=") for b in a.bind)}
    for name, df in sp.run(sp.PipelineSpec.from_json(Path(a.spec).read_text()), inputs).items():
        df.write.mode("overwrite").parquet(f"{a.out}/{name}")


if __name__ == "__main__":
    main()
