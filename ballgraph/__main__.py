"""python -m ballgraph run --graph random5 --method contract --beta 0.2 --sf-dir DIR"""

from __future__ import annotations

import argparse

from ballgraph.config import RunConfig
from ballgraph.operators.contract import component_sizes, connected_components
from ballgraph.session import local_session
from ballgraph.sources.graphs import GRAPHS, build


def main() -> None:
    parser = argparse.ArgumentParser(prog="ballgraph")
    parser.add_argument("command", choices=["run"])
    parser.add_argument("--graph", choices=sorted(GRAPHS), default="random5")
    parser.add_argument("--method", default="contract")
    parser.add_argument("--beta", type=float, default=0.2)
    parser.add_argument("--tie", default="any")
    parser.add_argument("--direction", default="push")
    parser.add_argument("--sf-dir", default="/root/testdata/sf0.001")
    args = parser.parse_args()
    spark = local_session()
    cfg = RunConfig(beta=args.beta, tie=args.tie, direction=args.direction)
    sizes = component_sizes(connected_components(build(args.graph, spark, args.sf_dir), args.method, cfg))
    sizes.orderBy("size", ascending=False).show(20)


if __name__ == "__main__":
    main()
