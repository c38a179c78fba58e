"""What a style does to a plan."""

from __future__ import annotations

import contextlib
import io

from pyspark.sql import DataFrame

from loomgraph.operators import monotone
from loomgraph.operators.triangles import triangle_list
from loomgraph.plans.rounds import scheduled
from loomgraph.plans.styles import StyleSpec, default_spec, legal


def explain_style(edges: DataFrame, algo: str, spec: StyleSpec | None = None, source: int = 0, mode: str = "formatted") -> str:
    """The plan of one round of bfs, sssp or cc, or of the triangles, under a style.

    The start of the rounds is run, the round itself isn't."""
    spec = spec or default_spec(algo)
    if why := legal(algo, spec):
        raise monotone.IllegalStyle("; ".join(why))
    kernels = {"bfs": monotone.BFS, "sssp": monotone.SSSP, "cc": monotone.CC}
    if algo in kernels:
        frame = monotone.round_plan(edges, kernels[algo], source, spec)
    elif algo == "tc":
        frame = triangle_list(edges, spec)
    else:
        raise ValueError(f"no single plan stands for a round of {algo}")
    told = io.StringIO()
    with scheduled(edges.sparkSession, spec), contextlib.redirect_stdout(told):
        frame.explain(mode)
    return told.getvalue()
