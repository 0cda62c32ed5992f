"""``python -m webcorpus mono tables out``: a collection by one of the two workflows, without programming."""

import argparse

from pyspark.sql import SparkSession

from webcorpus.workloads import collect_corpus


def main(argv: list[str] | None = None) -> None:
    parser = argparse.ArgumentParser(prog="webcorpus", description=__doc__)
    parser.add_argument("mode", choices=("mono", "bi"))
    parser.add_argument("tables", help="folder of pages.parquet, documents.parquet and benchmark.parquet")
    parser.add_argument("out", help="folder for the collection, as Parquet")
    parser.add_argument("--langs", nargs="+", help="one language for mono, two for bi")
    parser.add_argument("--t1", type=float, help="score that a relevant page exceeds")
    parser.add_argument("--t2", type=int, help="number of distinct terms that a relevant page exceeds")
    args = parser.parse_args(argv)
    chosen = {k: v for k, v in (("langs", args.langs and tuple(args.langs)), ("t1", args.t1), ("t2", args.t2)) if v is not None}
    collect_corpus(SparkSession.builder.getOrCreate(), args.tables, args.mode, **chosen).write.parquet(args.out)


if __name__ == "__main__":
    main()
