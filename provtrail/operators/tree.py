"""Path expressions over the combined structure of a trace.

``/`` steps to children, ``//`` to descendants, a step tests the type or takes
any (``*``), brackets test attributes (commas join tests), and a last ``/@name``
or ``/@*`` asks for attributes. Each step is an equi-join: on the parent, or on
the exploded list of ancestors.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..schema import NODE_KEY

_STEP = re.compile(r"(//|/)(@)?([\w.-]+|\*)((?:\[[^\]]*\])*)")
_TEST = re.compile(r"""\s*@?([\w.-]+)\s*=\s*(?:'([^']*)'|"([^"]*)")\s*""")


@dataclass(frozen=True)
class Step:
    deep: bool
    attribute: bool
    name: str
    tests: tuple[tuple[str, str], ...]


def parse_tests(text: str) -> tuple[tuple[str, str], ...]:
    """``a='x', b='y'`` as pairs."""
    out = []
    for part in text.split(","):
        m = _TEST.fullmatch(part)
        if not m:
            raise ValueError(f"not a test: {part!r}")
        out.append((m[1], m[2] if m[2] is not None else m[3]))
    return tuple(out)


def parse_path(text: str) -> list[Step]:
    text, at, steps = text.strip(), 0, []
    while at < len(text):
        m = _STEP.match(text, at)
        if not m:
            raise ValueError(f"not a path at {at}: {text!r}")
        tests = tuple(t for x in re.findall(r"\[([^\]]*)\]", m[4]) for t in parse_tests(x))
        steps.append(Step(m[1] == "//", bool(m[2]), m[3], tests))
        at = m.end()
    if not steps or any(s.attribute for s in steps[:-1]):
        raise ValueError(f"not a path: {text!r}")
    return steps


def combined(nodes: DataFrame) -> DataFrame:
    """The union of all version trees, deleted nodes included."""
    return nodes


def in_order(nodes: DataFrame) -> DataFrame:
    """Document order of each trace."""
    return nodes.orderBy("trace_id", "path", "node_id")


def select(nodes: DataFrame, path: str) -> DataFrame:
    """Rows of nodes that the path reaches, or (trace_id, node_id, attr, value) for attributes."""
    steps = parse_path(path)
    found: DataFrame | None = None
    for step in steps:
        if step.attribute:
            pairs = (nodes if found is None else found).select(*NODE_KEY, F.explode(F.map_entries("attrs")).alias("a")).select(*NODE_KEY, F.col("a.key").alias("attr"), F.col("a.value").alias("value"))
            return pairs if step.name == "*" else pairs.where(F.col("attr") == step.name)
        rows = nodes if step.name == "*" else nodes.where(F.col("type") == step.name)
        for name, value in step.tests:
            rows = rows.where(F.try_element_at("attrs", F.lit(name)) == value)
        if found is None:
            found = rows if step.deep else rows.where("parent_id IS NULL")
        elif step.deep:
            above = found.select("trace_id", F.col("node_id").alias("above"))
            hit = rows.select(*NODE_KEY, F.explode("ancestors").alias("above")).join(above, ["trace_id", "above"], "left_semi").select(*NODE_KEY).distinct()
            found = rows.join(hit, NODE_KEY, "left_semi")
        else:
            found = rows.join(found.select("trace_id", F.col("node_id").alias("parent_id")), ["trace_id", "parent_id"], "left_semi").select(*rows.columns)
    return found
