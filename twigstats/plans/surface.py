"""SQL surface: table functions over registered synopses, selectivity functions, and an advisory order of query edges."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql.functions import pandas_udf, udf, udtf

from ..operators.graph import SynopsisGraph
from .estimate import enumerate_mappings, estimate, pickled
from .twig import Node, parse


def register(spark: SparkSession, synopses: dict[str, SynopsisGraph]) -> None:
    """Adds twig_estimate(name, twig), one row (est); twig_mappings(name, twig), rows (mapping, est); and the scalars
    twig_est(name, twig) and value_sel(name, tag, condition), the selectivity of a value predicate from the tag's digests.

    Synopses travel with the functions; their size is their byte budget.
    """
    stored = {k: pickled(g) for k, g in synopses.items()}

    def graph(name: str, cache: dict = {}) -> SynopsisGraph:  # noqa: B006  kept by the worker
        import pickle

        if name not in cache:
            cache[name] = pickle.loads(stored[name])
        return cache[name]

    @udtf(returnType="est double")
    class TwigEstimate:
        def eval(self, name: str, twig: str):
            yield (float(estimate(graph(name), twig)),)

    @udtf(returnType="mapping string, est double")
    class TwigMappings:
        def eval(self, name: str, twig: str):
            for m, x in enumerate_mappings(graph(name), twig):
                yield " ".join(f"{tag}={c}" for tag, c in m), float(x)

    spark.udtf.register("twig_estimate", TwigEstimate)
    spark.udtf.register("twig_mappings", TwigMappings)
    spark.udf.register("value_sel", pandas_udf(lambda names, labels, twigs: pd.Series([_selectivity(graph(n), x, t) for n, x, t in zip(names, labels, twigs, strict=True)], dtype=float), "double"))
    spark.udf.register("twig_est", udf(lambda name, twig: float(estimate(graph(name), twig)), "double"))


def _selectivity(g: SynopsisGraph, label: str, condition: str) -> float:
    """Share of the elements of a tag that a condition like `in 1..10` holds for, over all clusters of the tag, by size."""
    pred = parse(f"/{label}[{condition}]").preds[0]
    own = [c for c in g.label if g.label[c] == label and g.vtype[c] == pred.vtype]
    total = sum(g.cnt[c] for c in own)
    return sum(g.cnt[c] * g.digest[c].selectivity(pred) for c in own) / total if total else 0.0


def edge_order(g: SynopsisGraph, twig: Node | str) -> list[tuple[str, float]]:
    """Child variables of a twig's first step with the estimated size of the twig cut down to each, smallest first: the order in which
    an engine should join them."""
    node = parse(twig) if isinstance(twig, str) else twig
    cut = [(c.tag, estimate(g, Node(node.axis, node.tag, node.preds, node.branches, [c], True))) for c in node.children]
    return sorted(cut, key=lambda x: (x[1], x[0]))
