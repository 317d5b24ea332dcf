"""Mixing sources to target weights by weighted sampling without replacement (exponential keys).

Sources in code-point order (null last) weigh 1, 2, 3, repeating, and share all words; a target stops at `max_epochs` times its source's
size and the excess is reshared by weight among the others until none is above. A source is taken in complete epochs first. The
rest of its target is a fraction of one more epoch: each document draws the key -ln(u)/quality weight, u from a keyed hash of
its id, documents are sorted by key within the source and their sizes summed up; those up to the remaining budget are taken once more
(the document on the border if that comes nearer to the target). Complete documents only.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import documents, free_name, materialise, n_words_of, release, shielded

WEIGHTS = (1, 2, 3)
MAX_EPOCHS = 3
SEED = "mix-1"
#: Weight of documents labelled good, labelled bad, not labelled.
QUALITY = (2.0, 0.5, 1.0)
#: Slices of a source by key. Only the slice in which the budget ends is sorted: of a source with a third of 1e9 documents, 80,000 rows.
SLICES = 4096


def uniform(key: Column, seed: str = SEED) -> Column:
    """A number in (0, 1) from md5 of the seed and the key's text; null counts as the empty key."""
    part = F.conv(F.substring(F.md5(F.concat(F.lit(seed + ":"), F.coalesce(key.cast("string"), F.lit("")))), 1, 12), 16, 10).cast("double")
    return (part + 0.5) / float(1 << 48)


def weighted(sizes: DataFrame) -> DataFrame:
    """Sources (_src nullable, source_size) with _w, their weight by place in code-point order, null last. Places are counted per range of sources."""
    ranged = sizes.repartitionByRange(F.col("_src").isNull(), "_src").withColumn("_part", F.spark_partition_id())
    ranged = materialise(ranged, "mix-sources")
    # one row per range
    begins = ranged.groupBy(F.col("_part").alias("_p")).agg(F.count(F.lit(1)).alias("_n"))
    begins = begins.select("_p", F.coalesce(F.sum("_n").over(W.orderBy("_p").rowsBetween(W.unboundedPreceding, -1)), F.lit(0).cast("long")).alias("_begin"))
    place = F.col("_begin") + F.row_number().over(W.partitionBy("_part").orderBy(F.col("_src").isNull(), "_src")) - 1
    picked = F.array(*map(F.lit, WEIGHTS))[F.pmod(place, F.lit(len(WEIGHTS))).cast("int")].cast("long")
    return ranged.join(begins, F.col("_part") == F.col("_p")).select("_src", "source_size", picked.alias("_w"))


def targets(sizes: DataFrame) -> DataFrame:
    """Per source (_src nullable, source_size): target. One row per source; a source of size 0 has target 0.

    The water level is (all words - words of the capped) / (weight of the others). Capping a source raises the level, so the capped ones are found
    by repeated sums, of which only one row each arrives here, until none is added.
    """
    w = materialise(weighted(sizes).withColumn("_cap", F.col("source_size") * MAX_EPOCHS), "mix-weights")
    rate = F.col("_cap") / F.col("_w")
    words, level, capped = w.agg(F.coalesce(F.sum("source_size"), F.lit(0))).first()[0], 0.0, -1
    while True:
        over = rate <= F.lit(level)
        full, open_, n = w.agg(F.coalesce(F.sum(F.when(over, F.col("_cap"))), F.lit(0)), F.coalesce(F.sum(F.when(~over, F.col("_w"))), F.lit(0)), F.count(F.when(over, 1))).first()
        if n == capped or not open_:
            break
        level, capped = (words - full) / open_, n
    # a source of size 0 has the cap 0
    return w.select("_src", "source_size", F.when(rate <= F.lit(level), F.col("_cap").cast("double")).otherwise(F.col("_w") * F.lit(level)).alias("target"))


def decisions(rows: DataFrame, labels: DataFrame | None) -> DataFrame:
    """Rows (_ka, _kb, _id, _src, _size, _m: equal rows, as many) with source_size, target, _epochs and _extra: how many of the equal rows are
    taken once more."""
    q = F.lit(QUALITY[2])
    if labels is not None:
        marks = labels.where(F.col("doc_id").isNotNull()).groupBy(F.col("doc_id").alias("_lid")).agg(F.max("quality").alias("_q"))
        q = F.when(F.col("_q") >= 1, QUALITY[0]).when(F.col("_q") < 1, QUALITY[1]).otherwise(QUALITY[2])
        rows = rows.join(marks, F.col("_id") == F.col("_lid"), "left")
    key = -F.log(uniform(F.col("_id"))) / q
    # the same quantiles of the exponential law for every source
    slice_ = F.floor((F.lit(1.0) - F.exp(-key)) * SLICES).cast("int")
    keyed = materialise(rows.select("_ka", "_kb", "_id", "_src", "_size", "_m", key.alias("_key"), slice_.alias("_slice")), "mix-keys")
    slices = materialise(keyed.groupBy("_src", "_slice").agg(F.sum(F.col("_size") * F.col("_m")).alias("_ssize")), "mix-slices")
    goal = targets(slices.groupBy("_src").agg(F.sum("_ssize").alias("source_size")))
    epochs = F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(F.lit(0)).cast("long")
    goal = goal.select(F.col("_src").alias("_src2"), "source_size", "target", epochs.alias("_epochs")).withColumn("_rest", F.col("target") - F.col("_epochs") * F.col("source_size"))
    run = W.partitionBy("_src").orderBy("_slice").rowsBetween(W.unboundedPreceding, -1)
    started = slices.withColumn("_start", F.coalesce(F.sum("_ssize").over(run), F.lit(0).cast("long")))
    # per source: the slice in which the rest ends, and the words before it
    ends = started.join(goal, F.col("_src").eqNullSafe(F.col("_src2"))).where((F.col("_start") <= F.col("_rest")) & (F.col("_rest") < F.col("_start") + F.col("_ssize")))
    ends = ends.groupBy(F.col("_src").alias("_src3")).agg(F.min(F.struct("_slice", "_start")).alias("_end"))
    plan = materialise(goal.join(ends, F.col("_src2").eqNullSafe(F.col("_src3")), "left").select("_src2", "source_size", "target", "_epochs", "_rest", "_end._slice", "_end._start").withColumnRenamed("_slice", "_border"), "mix-plan")
    placed = keyed.join(plan, F.col("_src").eqNullSafe(F.col("_src2")))
    out = ["_ka", "_kb", "_size", "_m", "source_size", "target", "_epochs"]
    before = F.col("_start") + F.coalesce(F.sum(F.col("_size") * F.col("_m")).over(W.partitionBy("_src").orderBy("_key", "_id", "_kb", "_size").rowsBetween(W.unboundedPreceding, -1)), F.lit(0).cast("long"))
    border = placed.where(F.col("_slice") == F.col("_border")).withColumn("_before", before)
    # once more, if the rest's end lies beyond the document's middle
    first = F.when(F.col("_before") + F.col("_size") / 2 < F.col("_rest"), F.lit(1)).otherwise(F.lit(0))
    several = F.when(F.col("_size") == 0, F.lit(0)).otherwise(F.least(F.col("_m"), F.greatest(F.lit(0), F.ceil((F.col("_rest") - F.col("_before")) / F.col("_size") - 0.5))))
    at = border.select(*out, F.when(F.col("_m") == 1, first).otherwise(several).cast("long").alias("_extra"))
    rest = placed.where(F.coalesce(F.col("_slice") != F.col("_border"), F.lit(True))).select(*out, F.when(F.col("_slice") < F.col("_border"), F.col("_m")).otherwise(F.lit(0)).cast("long").alias("_extra"))
    made = materialise(at.unionAll(rest), "mix-decisions")
    release(rows.sparkSession, keyed, slices, plan)
    return made


def _decided(docs: DataFrame, labels: DataFrame | None, id_col: str, text_col: str, source_col: str) -> tuple[DataFrame, list[Column]]:
    """docs under internal names with the struct _mix, and the columns that restore docs. Sizes and keys are decided without texts; texts move
    once, to their decisions."""
    docs, own, restored = shielded(docs)
    text, key, src = own[text_col], own[id_col], own[source_col]
    place = F.xxhash64(F.coalesce(key.cast("string"), F.lit("\u0000null")), F.lit("\u0000"), F.coalesce(src.cast("string"), F.lit("\u0000null")))
    known = docs.withColumn("_ka", place).withColumn("_kb", F.xxhash64(text))
    rows = known.select("_ka", "_kb", key.alias("_id"), src.alias("_src"), n_words_of(text).alias("_size")).groupBy("_ka", "_kb").agg(F.first("_id").alias("_id"), F.first("_src").alias("_src"), F.max("_size").alias("_size"), F.count(F.lit(1)).alias("_m"))
    found = decisions(rows, labels).withColumnRenamed("_ka", "_ja").withColumnRenamed("_kb", "_jb")
    joined = known.join(found, (F.col("_ka") == F.col("_ja")) & (F.col("_kb") == F.col("_jb")))
    # equal rows stand together already; as many of them as are taken once more
    nth = F.count(F.lit(1)).over(W.partitionBy("_ka", "_kb").rowsBetween(W.unboundedPreceding, W.currentRow))
    times = F.col("_epochs") + F.when(nth <= F.col("_extra"), 1).otherwise(0)
    taken = F.struct(F.col("_size").alias("size"), "source_size", "target", (F.col("_size") * times).cast("long").alias("taken"))
    return joined.select(*docs.columns, taken.alias("_mix")), restored


def mix(docs: DataFrame, labels: DataFrame | None = None, *, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source") -> DataFrame:
    """docs with the struct _mix (size, source_size, target, taken) added (with an underscore more where docs has a column of that name); taken / size
    is the number of times to repeat a document.

    Null text has size 0 and is never taken; a text of any length counts whole; null is a source of its own; labels: doc_id, quality (several labels of
    an id: the best counts); repeated rows are documents of their own; an empty table gives no rows; other columns pass through whatever their names.
    """
    out, restored = _decided(docs, labels, id_col, text_col, source_col)
    return out.select(*restored, F.col("_mix").alias(free_name("_mix", docs.columns)))


def mixed(docs: DataFrame, labels: DataFrame | None = None, *, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source") -> DataFrame:
    """The mix itself: each document's row as often as it is taken; the cases are those of `mix`."""
    out, restored = _decided(docs, labels, id_col, text_col, source_col)
    times = F.when(F.col("_mix.size") > 0, (F.col("_mix.taken") / F.col("_mix.size")).cast("int")).otherwise(0)
    return out.withColumn("_mix", F.explode(F.array_repeat(F.lit(1), times))).select(*restored)


def op4_source_mixing(spark, sf_dir: str) -> DataFrame:
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    return mix(documents(spark, sf_dir).select("doc_id", "source", "text"), labels).select("doc_id", "_mix.*")


SQL = {
    "op4_source_mixing": f"""
with d as (
  select doc_id, source, text, len(list_filter(string_split_regex(coalesce(text, ''), '[ \\t\\n\\x0B\\f\\r]+'), lambda x: x <> ''))::bigint as size,
    (('0x' || substr(md5('{SEED}:' || coalesce(doc_id::varchar, '')), 1, 12))::bigint::double + 0.5) / {float(1 << 48)!r} as u,
    coalesce((select case when max(quality) >= 1 then {QUALITY[0]} when max(quality) < 1 then {QUALITY[1]} end from labels l where l.doc_id = documents.doc_id), {QUALITY[2]}) as q
  from documents),
s as (select source, sum(size)::bigint as source_size from d group by source),
w as (select *, 1 + (row_number() over (order by source nulls last) - 1) % 3 as weight, {MAX_EPOCHS} * source_size as cap from s),
r as (
  select *, (sum(source_size) over () - coalesce(sum(cap) over before, 0)) / (sum(weight) over () - coalesce(sum(weight) over before, 0)) as level
  from w window before as (order by cap / weight, source nulls last rows between unbounded preceding and 1 preceding)),
g as (
  select source, source_size, case when cap <= level * weight then cap::double
    else weight * (select min_by(x.level, x.cap / x.weight) from r x where x.cap > x.level * x.weight) end as target from r),
o as (
  select doc_id, size, source_size, target, case when source_size > 0 then floor(target / source_size)::bigint else 0 end as epochs,
    coalesce(sum(size) over (partition by d.source order by -ln(u) / q, doc_id, size rows between unbounded preceding and 1 preceding), 0) as before
  from d join g on d.source is not distinct from g.source)
select doc_id, size, source_size, target,
  (size * (epochs + case when before + size / 2 < target - epochs * source_size then 1 else 0 end))::bigint as taken
from o"""
}
