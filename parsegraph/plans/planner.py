"""Which filter and path a code allows, and what a job will do."""

from __future__ import annotations

from pyspark.sql import DataFrame

from ..functions.codes import Code, clashes, get_code, known_to, min_slack, satisfies_triangle

#: Beyond so many clashing pairs of lengths the label comparisons cost more than reading all edges.
MOST_CLASHES = 64


def choose_rule(code: Code | str) -> str:
    """'triangle' if joining two elements never costs bits, otherwise 'guarded': with label comparisons."""
    return "triangle" if satisfies_triangle(code) else "guarded"


def choose_path_rule(code: Code | str, longest: int = 0) -> str:
    """The filter of the path for texts whose longest element is `longest`: the rule of the code, or 'none' (all edges)
    where a code that is only checked up to some length meets longer elements, or clashes too often."""
    c = get_code(code)
    known = known_to(c)
    if known is not None and longest > known or len(clashes(c)) > MOST_CLASHES:
        return "none"
    return "guarded" if clashes(c) else "triangle"


def explain_recompress(df: DataFrame, code: Code | str) -> str:
    c = get_code(code)
    rule = choose_rule(c)
    how = "interval filter, two integers for each vertex" if rule == "triangle" else f"interval filter and label comparisons at the length pairs {clashes(c)[:MOST_CLASHES]}"
    return "\n".join([
        f"code {c.name}: window {c.window}, offset classes {c.bounds}, least slack {min_slack(c)}",
        f"filter: {rule} ({how})",
        "path: segments between mandatory cuts side by side; one Arrow pass for decode, reach, filter, path and encode; no shuffle of text",
        df._jdf.queryExecution().simpleString(),
    ])
