"""The queries of the graph engine by name, with their SQL."""

from __future__ import annotations

from walkpush import methods, operators, streaming


def entry(spark, sf_dir):
    """The ten parts most relevant to customer 0."""
    from walkpush.graph import Graph
    from walkpush.single_source import single_source
    from walkpush.topk import ranked

    return ranked(single_source(Graph.load(spark, sf_dir, "basket"), [0]).where("v % 2 = 1"), 10)


def queries():
    """All by name; the experiments, which take longest, come last."""
    found = {**methods.QUERIES, **operators.QUERIES, **streaming.QUERIES}
    return dict(sorted(found.items(), key=lambda x: x[0].startswith("workload_")))


def oracles():
    return {**methods.ORACLES, **operators.ORACLES, **streaming.ORACLES}
