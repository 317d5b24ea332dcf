"""Cube schemas on the given tables."""

from __future__ import annotations

from ..schema import CubeSchema, Hierarchy, banded, date_levels, integer_levels, level, time_levels

EV = CubeSchema(
    (
        Hierarchy("T", time_levels("ts")),
        Hierarchy("E", (level("type", "event_type"),)),
        Hierarchy("U", integer_levels("user_id", {"user": 1, "u4": 4, "u16": 16, "u64": 64})),
        Hierarchy("V", (level("band", banded("value", [100.0, 300.0], ["low", "medium", "high"])),)),
    ),
    source="(select *, cast(json_extract_string(props, '$.k') as bigint) as k from events)",
    columns=("ts", "event_type", "user_id", "value", "k"),
)

SALES = CubeSchema(
    (
        Hierarchy("S", date_levels("l_shipdate")),
        Hierarchy("O", date_levels("o_orderdate")),
        Hierarchy("C", (level("customer", "c_custkey"), level("nation", "cast(c_nationkey as bigint)"), level("region", "cast(c_regionkey as bigint)"))),
        Hierarchy("L", (level("supplier", "s_suppkey"), level("nation", "cast(s_nationkey as bigint)"), level("region", "cast(s_regionkey as bigint)"))),
        Hierarchy("B", (level("part", "p_partkey"), level("brand", "p_brand"), level("type", "p_type")), (("part", "brand"), ("part", "type"))),
        Hierarchy("Q", integer_levels("l_quantity", {"unit": 1, "q4": 4, "q16": 16})),
        Hierarchy("Z", integer_levels("p_size", {"size": 1})),
        Hierarchy("F", (level("flag", "l_returnflag"),)),
    ),
    source="""(select l.*, o.o_orderdate, o.o_custkey, p.p_partkey, p.p_brand, p.p_type, p.p_size, p.p_retailprice, s.s_suppkey, s.s_nationkey, sn.n_regionkey as s_regionkey,
  c.c_custkey, c.c_nationkey, cn.n_regionkey as c_regionkey
  from lineitem l join orders o on l_orderkey = o_orderkey join part p on l_partkey = p_partkey join supplier s on l_suppkey = s_suppkey
  join nation sn on s.s_nationkey = sn.n_nationkey join customer c on o_custkey = c_custkey join nation cn on c.c_nationkey = cn.n_nationkey)""",
    columns=("l_shipdate", "o_orderdate", "c_custkey", "s_suppkey", "p_partkey", "l_quantity"),
)

DOCS = CubeSchema(
    (Hierarchy("G", (level("lang", "lang"),)), Hierarchy("S", (level("source", "source"),)), Hierarchy("N", integer_levels("n_chars", {"chars": 1, "k": 1000}))),
    source="(select d.doc_id, lang, source, n_chars, quality, toxic from documents d left join (select doc_id, max(quality) as quality, max(toxic) as toxic from labels group by doc_id) l on d.doc_id = l.doc_id)",
    columns=("lang", "source", "n_chars"),
)

CONV = CubeSchema(
    (Hierarchy("V", (level("conv", "cast(conv_id as bigint)"),)), Hierarchy("T", integer_levels("turn", {"turn": 1})), Hierarchy("R", (level("role", "role"),))),
    source="conversations",
    columns=("conv_id", "turn", "role", "text"),
)

SYNTH = CubeSchema(
    (*[Hierarchy(f"A{i}", integer_levels(f"a{i}", {"l1": 1, "l2": 4, "l3": 16, "l4": 64})) for i in range(1, 5)], *[Hierarchy(f"T{i}", time_levels(f"t{i}")) for i in (1, 2)]),
    columns=("a1", "a2", "a3", "a4", "t1", "t2", "x"),
)
