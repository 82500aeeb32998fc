"""Rules as a graph of nodes with levels and edges."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.codes import dotted, node_level, pattern
from ..operators.taxonomy import Taxonomy


def rule_graph(rules: DataFrame, tax: Taxonomy) -> tuple[DataFrame, DataFrame]:
    """``nodes(code, level, label)`` and ``edges(source, target, level, support, confidence)``."""
    nodes = rules.select(F.explode(F.concat("antecedent", "consequent")).alias("code")).distinct()
    nodes = nodes.select("code", node_level(F.col("code"), tax.layout).alias("level"), dotted(F.col("code"), tax.layout).alias("label"))
    edges = rules.select(pattern(F.col("antecedent")).alias("source"), pattern(F.col("consequent")).alias("target"), "level", "support", "confidence")
    return nodes, edges


def _top(rules: DataFrame, n: int) -> list:
    return rules.orderBy(F.desc("support"), "antecedent", "consequent").limit(n).collect()


def to_dot(rules: DataFrame, tax: Taxonomy, n: int = 100) -> str:
    """The ``n`` best supported rules in DOT."""
    name = lambda codes: " & ".join(".".join(str(d) if d else "*" for d in tax.layout.digits(c)) for c in codes)
    lines = [f'  "{name(r["antecedent"])}" -> "{name(r["consequent"])}" [label="{r["support"]:.4f} / {r["confidence"]:.2f}", level={r["level"]}];' for r in _top(rules, n)]
    return "\n".join(["digraph rules {", *lines, "}"])


def to_json(rules: DataFrame, tax: Taxonomy, n: int = 100) -> str:
    rows = [{"level": r["level"], "antecedent": [list(tax.layout.digits(c)) for c in r["antecedent"]], "consequent": [list(tax.layout.digits(c)) for c in r["consequent"]], "support": r["support"], "confidence": r["confidence"]} for r in _top(rules, n)]
    return json.dumps(rows)
