"""The block-key calculus: the minimal key under which every measure of a graph can be evaluated inside single blocks.

A key has a level and possibly a range per attribute. Ranges are kept in the block's view: a block of the key's region x reads the regions [x + lo, x + hi].
"""

from __future__ import annotations

from dataclasses import dataclass

from .graph import MeasureGraph
from .schema import ALL, CubeSchema, Grain, Offset


@dataclass(frozen=True)
class BlockKey:
    grain: Grain
    ranges: tuple[tuple[str, Offset], ...] = ()

    @staticmethod
    def of(ranges: dict[str, tuple[int, int]] | None = None, **levels: str) -> BlockKey:
        return BlockKey(Grain.of(**levels), tuple(sorted((a, Offset(*o)) for a, o in (ranges or {}).items() if tuple(o) != (0, 0))))

    def range(self, attribute: str) -> Offset:
        return dict(self.ranges).get(attribute, Offset())

    def __str__(self) -> str:
        parts = [f"{a}:{x}" + (f"({self.range(a).lo},{self.range(a).hi})" if self.range(a) else "") for a, x in self.grain.levels]
        return "<" + ", ".join(parts) + ">"

    def covers(self, other: BlockKey, schema: CubeSchema) -> bool:
        """Is every block of `other` inside one of ours? Where `other` has no range, our level must generalise its level; where it has one, ours is
        ALL, the same level with a range around it, or a coarser level with a range around the translated one."""
        for h in schema.hierarchies:
            mine, theirs = self.grain.level(h.name), other.grain.level(h.name)
            if mine == ALL:
                continue
            if not h.coarser_or_equal(mine, theirs):
                return False
            need = h.translate(other.range(h.name), theirs, mine)
            have = self.range(h.name)
            if need.lo < have.lo or need.hi > have.hi:
                return False
        return True


def widen(key: BlockKey, grain: Grain, offsets: dict[str, Offset], schema: CubeSchema) -> BlockKey:
    """The key of a measure over siblings, from its source's key: ranges add up, at the key's level."""
    ranges = dict(key.ranges)
    for a, o in offsets.items():
        at = key.grain.level(a)
        if at != ALL:
            step = schema[a].translate(Offset(min(o.lo, 0), max(o.hi, 0)), grain.level(a), at)
            ranges[a] = Offset(key.range(a).lo, key.range(a).hi).plus(step)
    return BlockKey(key.grain, tuple(sorted((a, o) for a, o in ranges.items() if o)))


def merge(schema: CubeSchema, *keys: BlockKey) -> BlockKey:
    """The key that serves all of keys: common levels, hulls of the translated ranges."""
    grain = schema.lca(*[k.grain for k in keys])
    ranges = {}
    for h in schema.hierarchies:
        at = grain.level(h.name)
        if at == ALL:
            continue
        o = Offset()
        for k in keys:
            o = o.hull(h.translate(k.range(h.name), k.grain.level(h.name), at))
        if o:
            ranges[h.name] = o
    return BlockKey(grain, tuple(sorted(ranges.items())))


def measure_keys(graph: MeasureGraph) -> dict[str, BlockKey]:
    """The minimal key of each measure alone. A measure's own grain takes part, so the home region is always in its block."""
    out: dict[str, BlockKey] = {}
    for m in graph.topo():
        parts = [BlockKey(m.grain)]
        for relation, s in m.inputs:
            if relation == "before":  # a range without an end: the attribute goes to ALL
                (a, _), source = m.offsets[0], out[s]
                levels = {b: x for b, x in source.grain.levels if b != a}
                parts.append(BlockKey(Grain.of(**levels), tuple((b, o) for b, o in source.ranges if b != a)))
                continue
            parts.append(widen(out[s], m.grain, dict(m.offsets), graph.schema) if relation == "siblings" else out[s])
        out[m.name] = merge(graph.schema, *parts)
    return out


def minimal_key(graph: MeasureGraph) -> BlockKey:
    return merge(graph.schema, *measure_keys(graph).values())


def is_feasible(key: BlockKey, graph: MeasureGraph) -> bool:
    return key.covers(minimal_key(graph), graph.schema)


def generalize(key: BlockKey, schema: CubeSchema, attribute: str, level: str) -> BlockKey:
    """The key with one attribute at a coarser level; its range is translated."""
    h, at = schema[attribute], key.grain.level(attribute)
    if not h.coarser_or_equal(level, at):
        raise ValueError(f"{level} does not generalise {at}")
    levels = {**dict(key.grain.levels), attribute: level}
    ranges = {a: (o.lo, o.hi) for a, o in key.ranges}
    if attribute in ranges:
        o = h.translate(key.range(attribute), at, level)
        ranges[attribute] = (o.lo, o.hi)
    return BlockKey.of({a: o for a, o in ranges.items() if levels.get(a, ALL) != ALL}, **levels)


def record_side(key: BlockKey) -> dict[str, Offset]:
    """The ranges as displacements from a record to the blocks that read it."""
    return {a: o.mirrored() for a, o in key.ranges}
