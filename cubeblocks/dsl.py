"""Text and dict front end of measure graphs.

One measure per line:
    name @ attr:level,attr:level = agg(value)                    basic
    name = expr of a, b                                          same region
    name @ ... = agg children source
    name @ ... = parent source
    name = agg siblings source attr(lo,hi)[, attr(lo,hi)]
    name @ ... = expr using same:a, children:b, parent:c
"""

from __future__ import annotations

import re

from .graph import MeasureGraph
from .schema import CubeSchema, Grain, Offset


def _grain(text: str) -> Grain:
    return Grain.of(**dict(p.strip().split(":") for p in text.split(",") if p.strip()))


def parse_graph(spec: str | list[dict], schema: CubeSchema) -> MeasureGraph:
    graph = MeasureGraph(schema)
    if not isinstance(spec, str):
        for d in spec:
            d = dict(d)
            method = d.pop("kind")
            if "grain" in d:
                d["grain"] = Grain.of(**d["grain"])
            if "offsets" in d:
                d["offsets"] = {a: Offset(*o) for a, o in d["offsets"].items()}
            getattr(graph, {"children": "from_children", "parent": "from_parent", "siblings": "from_siblings"}.get(method, method))(**d)
        return graph
    for line in filter(None, (x.split("--")[0].strip() for x in spec.splitlines())):
        head, body = (x.strip() for x in line.split("=", 1))
        name, _, at = (x.strip() for x in head.partition("@"))
        grain = _grain(at)
        if m := re.fullmatch(r"(\w+) children (\w+)", body):
            graph.from_children(name, grain, m[1], m[2])
        elif m := re.fullmatch(r"parent (\w+)", body):
            graph.from_parent(name, grain, m[1])
        elif m := re.fullmatch(r"(\w+) siblings (\w+) (.+)", body):
            offsets = {a: Offset(int(lo), int(hi)) for a, lo, hi in re.findall(r"(\w+)\((-?\d+),\s*(-?\d+)\)", m[3])}
            graph.from_siblings(name, m[1], m[2], offsets)
        elif m := re.fullmatch(r"(.+) using (.+)", body):
            graph.combine(name, grain, m[1], [tuple(p.strip().split(":")) for p in m[2].split(",")])
        elif m := re.fullmatch(r"(.+) of ([\w, ]+)", body):
            graph.same(name, m[1], [p.strip() for p in m[2].split(",")])
        elif m := re.fullmatch(r"(\w+)\((.*)\)", body):
            graph.basic(name, grain, m[1], m[2] or "1")
        else:
            raise ValueError(f"cannot read: {line}")
    return graph
