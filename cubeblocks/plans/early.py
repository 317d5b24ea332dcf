"""Early aggregation: partial states where the records are read, merged inside the blocks."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from ..graph import ALGEBRAIC, DISTRIBUTIVE, Measure, MeasureGraph

#: Groups that a task holds before it sends its states on.
GROUPS = 200_000


def eligible(graph: MeasureGraph) -> bool:
    """All basic measures merge from partial states."""
    return all(m.agg in DISTRIBUTIVE | ALGEBRAIC for m in graph.topo() if m.kind == "basic")


def merged_sql(m: Measure) -> str:
    """The measure from state columns v_<name>_{n,s,q,lo,hi}; q is the sum of squared distances from the state's own mean."""
    v = f"v_{m.name}"
    n, s = f"sum({v}_n)", f"sum({v}_s)"
    # one state per task and region: merged pair by pair by counts, means and distances, which does not cancel far from 0
    states = f"filter(collect_list(struct({v}_n as n, {v}_s / {v}_n as a, {v}_q as q)), x -> x.n > 0)"
    merged = f"aggregate({states}, struct(0L as n, 0D as a, 0D as q), (x, y) -> struct(x.n + y.n as n, x.a + (y.a - x.a) * y.n / (x.n + y.n) as a, x.q + y.q + (y.a - x.a) * (y.a - x.a) * x.n * y.n / (x.n + y.n) as q), x -> case when x.n > 1 then x.q / (x.n - 1) end)"
    var = f"cast({merged} as double)"
    return {
        "count": f"coalesce({n}, 0L)",
        "sum": f"cast({s} as double)",
        "avg": f"cast(case when {n} > 0 then {s} / {n} end as double)",
        "min": f"min({v}_lo)",
        "max": f"max({v}_hi)",
        "bool_or": f"max({v}_hi)",
        "bool_and": f"min({v}_lo)",
        "variance": var,
        "stddev": f"sqrt({var})",
    }[m.agg]


def partial_states(rows: DataFrame, graph: MeasureGraph) -> DataFrame:
    """rows (level and v_ columns) to one state row per finest region and task batch."""
    keys = [c for c in rows.columns if not c.startswith("v_")]
    basics = [m for m in graph.topo() if m.kind == "basic"]
    kinds = {f.name: f.dataType.simpleString() for f in rows.schema.fields}
    want: list[tuple[str, str, str, str]] = []  # value column, arrow aggregate, state column, type
    for m in basics:
        v = f"v_{m.name}"
        if m.agg in ("count", "avg", "variance", "stddev"):
            want.append((v, "count", f"{v}_n", "bigint"))
        if m.agg in ("sum", "avg", "variance", "stddev"):
            want.append((f"{v}_f", "sum", f"{v}_s", "double"))
        if m.agg in ("variance", "stddev"):
            want.append((f"{v}_f", "variance", f"{v}_q", "double"))
        if m.agg in ("min", "bool_and"):
            want.append((v, "min", f"{v}_lo", kinds[v]))
        if m.agg in ("max", "bool_or"):
            want.append((v, "max", f"{v}_hi", kinds[v]))
    merge = {"count": "sum", "sum": "sum", "min": "min", "max": "max", "variance": "sum"}
    spread = [w[0].removesuffix("_f") for w in want if w[1] == "variance"]

    def run(batches):
        import pyarrow.compute as pc

        def grouped(table, aggs, names):
            out = table.group_by(keys, use_threads=False).aggregate(aggs)
            return out.rename_columns([*keys, *names] if out.column_names[0] in keys else [*names, *keys]).select([*keys, *names])

        names = [w[2] for w in want]
        held = None

        def distances(table):
            """Variances of one batch's groups to sums of squared distances."""
            for v in spread:
                q = pc.fill_null(pc.multiply(table.column(f"{v}_q"), pc.cast(table.column(f"{v}_n"), pa.float64())), 0.0)
                table = table.set_column(table.column_names.index(f"{v}_q"), f"{v}_q", q)
            return table

        def merged(table):
            """States of equal regions: distances grow by those of the states' means from the common one."""
            if spread:
                codes = table.append_column("_at", pa.array(np.arange(len(table)))).select([*keys, "_at"])
                group = np.empty(len(table), np.int64)
                lists = codes.group_by(keys, use_threads=False).aggregate([("_at", "list")]).column("_at_list").combine_chunks() if keys else None
                if lists is None:
                    group[:] = 0
                else:
                    group[lists.flatten().to_numpy()] = np.repeat(np.arange(len(lists)), lists.value_lengths().to_numpy())
                for v in spread:
                    n, t, q = (pc.fill_null(pc.cast(table.column(f"{v}_{c}"), pa.float64()), 0.0).to_numpy() for c in "nsq")
                    own = np.divide(t, n, out=np.zeros(len(n)), where=n > 0)
                    whole = np.bincount(group, weights=n)
                    mean = np.divide(np.bincount(group, weights=t), whole, out=np.zeros(len(whole)), where=whole > 0)
                    table = table.set_column(table.column_names.index(f"{v}_q"), f"{v}_q", pa.array(q + n * (own - mean[group]) ** 2))
            return grouped(table, [(n, merge[f]) for _, f, n, _ in want], names)

        for batch in batches:
            table = pa.Table.from_batches([batch])
            for v, _, _, _ in want:
                base = v.removesuffix("_f") if v.endswith("_f") else v
                if v != base and v not in table.column_names:
                    table = table.append_column(v, pc.cast(table.column(base), pa.float64()))
            part = distances(grouped(table, [(v, f) for v, f, _, _ in want], names))
            held = part if held is None else merged(pa.concat_tables([held, part]))
            if len(held) >= GROUPS:
                yield from held.to_batches()
                held = None
        if held is not None:
            yield from held.to_batches()

    schema = ", ".join([f"{k} {kinds[k]}" for k in keys] + [f"{n} {t}" for _, _, n, t in want])
    return rows.mapInArrow(run, schema)


def early_gain(rows: DataFrame, fraction: float = 0.05, seed: int = 1) -> float:
    """Share of rows that early aggregation would save, estimated for a task on whole partitions' worth of rows: a sample of rows would miss the repeats
    within a region, so regions are sampled by their hash and all their rows counted, per task as states are made. Near 0: not worth it."""
    from pyspark.sql import functions as F

    keys = [c for c in rows.columns if not c.startswith("v_")]
    if not keys:
        return 1.0
    share = F.pmod(F.xxhash64(*keys, F.lit(seed)), F.lit(1_000_000)) < int(1_000_000 * fraction)
    per_task = rows.where(share).groupBy(F.spark_partition_id().alias("_task"), *keys).agg(F.count(F.lit(1)).alias("_n"))
    n, groups = per_task.agg(F.coalesce(F.sum("_n"), F.lit(0)), F.count(F.lit(1))).first()
    return 1.0 - min(1.0, groups / n) if n else 0.0
