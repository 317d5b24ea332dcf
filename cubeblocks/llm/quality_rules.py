"""Quality rules whose cutoffs are chosen with a guaranteed bound on false rejections per stratum.

Every document gets fixed text counts and fails the base rules on them. On top, for each stratum (language) and each rule a cutoff
is taken from a fixed ladder. The labelled good documents of the stratum that pass the base rules are the holdout; a cutoff is
certified when an exact binomial test rejects "the false-rejection rate exceeds the rule's share of the risk" at the level
that Bonferroni's correction leaves for each of all tests (strata x rules x cutoffs). The sharpest certified cutoff is used; where none
is certified the rule stays off in that stratum.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import SEPARATOR_RUN, WORD_SEPARATORS, documents, free_name, materialise, shielded

#: Rule name -> cutoffs, from the mildest to the sharpest. A document is rejected when its value is above the cutoff.
LADDERS: dict[str, tuple[float, ...]] = {
    "symbol_share": (0.5, 0.4, 0.3, 0.25, 0.2, 0.15, 0.1, 0.08, 0.06, 0.04, 0.03, 0.02),
    "dup_line_share": (0.9, 0.8, 0.7, 0.6, 0.5, 0.4, 0.3, 0.2),
    "repeat_word_share": (0.45, 0.4, 0.35, 0.3, 0.25, 0.2, 0.15, 0.1),
    "mean_word_chars": (30.0, 20.0, 16.0, 14.0, 12.0, 11.0, 10.0),
    "capital_share": (0.9, 0.8, 0.7, 0.6, 0.5, 0.4, 0.3),
}
RISK = 0.05
ERROR = 0.05
SYMBOLS = "#*$%&|<>"


def with_counts(docs: DataFrame, text: Column, keep: list[Column]) -> DataFrame:
    """keep and the struct _c: n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, n_lines, n_capitals (long); zeros for null text.

    The steps are projections of their own, so that each array is made once and sorted as primitive values. A three-word window is a
    64-bit hash. To find the windows that occur again, hashes and positions are packed into one long (the position in as many low bits
    as the text needs), sorted, and neighbours with equal upper bits compared by their full hashes.
    """
    t = F.col("_t")
    names = [f"_keep{i}" for i in range(len(keep))]
    x = docs.select(*[k.alias(n) for k, n in zip(keep, names, strict=True)], F.coalesce(text, F.lit("")).alias("_t"))
    x = x.select(*names, t, F.array_remove(F.split(t, SEPARATOR_RUN), "").alias("_w"), F.filter(F.split(t, "\n"), lambda x: F.translate(x, WORD_SEPARATORS, "") != "").alias("_l"))
    plain = [
        F.size("_w").cast("long").alias("n_words"),
        F.length(F.translate(t, WORD_SEPARATORS, "")).cast("long").alias("word_chars"),
        (F.length(t) - F.length(F.translate(t, SYMBOLS, ""))).cast("long").alias("n_symbols"),
        (F.size("_l") - F.size(F.array_distinct("_l"))).cast("long").alias("n_dup_lines"),
        F.size("_l").cast("long").alias("n_lines"),
        (F.length(t) - F.length(F.translate(t, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", ""))).cast("long").alias("n_capitals"),
    ]
    w = F.col("_w")
    windows = F.when(F.size(w) < 4, F.array().cast("array<bigint>")).otherwise(F.slice(F.transform(w, lambda x, i: F.xxhash64(x, F.get(w, i + 1), F.get(w, i + 2))), F.lit(1), F.size(w) - 2))
    x = x.select(*names, F.struct(*plain).alias("_p"), windows.alias("_h"))
    left = lambda v: F.call_function("shiftleft", v, F.col("_bits"))
    right = lambda v: F.call_function("shiftright", v, F.col("_bits"))
    bits = F.length(F.bin(F.size("_h")))
    low = left(F.lit(1).cast("long")) - 1
    x = x.select(*names, "_p", "_h", bits.alias("_bits"), (F.size(F.array_distinct("_h")) < F.size("_h")).alias("_again"))
    packed = F.transform("_h", lambda v, i: left(right(v)).bitwiseOR(i.cast("long")))
    x = x.select(*names, "_p", "_h", "_bits", F.when(F.col("_again"), F.sort_array(packed)).otherwise(F.array().cast("array<bigint>")).alias("_s"))
    s, h = F.col("_s"), F.col("_h")

    def meets(v: Column, other: Column) -> Column:
        at = lambda y: F.get(h, y.bitwiseAND(low).cast("int"))
        return F.coalesce((right(v) == right(other)) & (at(v) == at(other)), F.lit(False))

    again = F.filter(s, lambda v, i: meets(v, F.get(s, i - 1)) | meets(v, F.get(s, i + 1)))
    x = x.select(*names, "_p", F.transform(again, lambda v: v.bitwiseAND(low)).alias("_at"), F.size(s).alias("_n"))
    covered = F.when(F.col("_n") == 0, F.lit(0)).otherwise(F.size(F.array_distinct(F.flatten(F.transform("_at", lambda v: F.array(v, v + 1, v + 2))))))
    counts = F.struct(*[F.col("_p")[n].alias(n) for n in ("n_words", "word_chars", "n_symbols", "n_dup_lines")], covered.cast("long").alias("n_repeat_words"), *[F.col("_p")[n].alias(n) for n in ("n_lines", "n_capitals")])
    return x.select(*names, counts.alias("_c"))


def rule_values(c: Column) -> dict[str, Column]:
    """A rule's value from the counts; 0 where its divisor is 0."""
    share = lambda a, b: F.when(b > 0, a / b).otherwise(F.lit(0.0))
    return {
        "symbol_share": share(c["n_symbols"], c["word_chars"]),
        "dup_line_share": share(c["n_dup_lines"], c["n_lines"]),
        "repeat_word_share": share(c["n_repeat_words"], c["n_words"]),
        "mean_word_chars": share(c["word_chars"], c["n_words"]),
        "capital_share": share(c["n_capitals"], c["word_chars"]),
    }


def base_failed(c: Column) -> Column:
    return (c["n_words"] < 50) | (100 * c["n_repeat_words"] > 50 * c["n_words"])


def log_binomial_tail(n: Column, k: Column, p: float) -> Column:
    """ln P(Binomial(n, p) <= k), summed term by term in logarithms."""
    odds = F.log(F.lit(p)) - F.log(F.lit(1.0 - p))

    def step(acc: Column, i: Column) -> Column:
        term = acc["term"] + F.log((n - i + 1).cast("double") / i) + odds
        top, low = F.greatest(acc["total"], term), F.least(acc["total"], term)
        return F.struct(term.alias("term"), (top + F.log1p(F.exp(low - top))).alias("total"))

    first = n.cast("double") * F.log(F.lit(1.0 - p))
    start = F.struct(first.alias("term"), first.alias("total"))
    return F.when(k <= 0, first).otherwise(F.aggregate(F.sequence(F.lit(1).cast("long"), F.greatest(k, F.lit(1).cast("long"))), start, step)["total"])


def certified_cutoffs(scored: DataFrame, labels: DataFrame, risk: float = RISK, error: float = ERROR) -> DataFrame:
    """One row per stratum with a map rule -> sharpest certified cutoff.

    scored has _id, _stratum, _failed and _v (array of rule values in the ladders' order). labels: doc_id, quality; a document with
    several labels counts as good if one of them is 1. An empty holdout certifies nothing.
    """
    rules = list(LADDERS)
    tests = sum(map(len, LADDERS.values()))
    good = labels.where(F.col("quality") == 1).select(F.col("doc_id").alias("_good")).distinct()
    held = scored.where(~F.col("_failed")).join(good, F.col("_id") == F.col("_good"), "left_semi")
    ladder = F.array(*[F.struct(F.lit(r).alias("rule"), F.lit(float(c)).alias("cutoff"), F.lit(i).alias("at")) for i, r in enumerate(rules) for c in LADDERS[r]])
    # counted before anything is shuffled: one small row per stratum
    counts = held.groupBy("_stratum").agg(F.count(F.lit(1)).alias("_n"), *[F.sum((F.col("_v")[i] > c).cast("long")).alias(f"_k_{i}_{j}") for i, r in enumerate(rules) for j, c in enumerate(LADDERS[r])])
    ks = F.array(*[F.col(f"_k_{i}_{j}") for i, r in enumerate(rules) for j in range(len(LADDERS[r]))])
    strata = counts.agg(F.count(F.lit(1)).alias("_strata"))
    share = risk / len(rules)
    tested = (
        counts.crossJoin(F.broadcast(strata))  # one row: the number of strata
        .select("_stratum", "_n", "_strata", F.explode(F.arrays_zip(ladder.alias("t"), ks.alias("k"))).alias("_x"))
        .select("_stratum", "_n", "_strata", F.col("_x.t.rule").alias("rule"), F.col("_x.t.cutoff").alias("cutoff"), F.col("_x.k").alias("_k"))
    )
    # beyond the expected number of rejections the tail is over the level in any case
    sure = F.when(F.col("_k") >= share * F.col("_n"), F.lit(0.0)).otherwise(log_binomial_tail(F.col("_n"), F.col("_k"), share))
    passed = tested.where(sure <= F.log(F.lit(error) / (F.col("_strata") * tests)))
    best = passed.groupBy("_stratum", "rule").agg(F.min("cutoff").alias("cutoff"))
    return best.groupBy("_stratum").agg(F.map_from_entries(F.collect_list(F.struct("rule", "cutoff"))).alias("_cutoffs"))


def _judged(docs: DataFrame, labels: DataFrame, id_col: str, text_col: str, stratum_col: str, risk: float, error: float, keep_text: bool) -> tuple[DataFrame, list[Column]]:
    """docs under internal names with the struct _quality, and the columns that restore docs."""
    c, names = F.col("_c"), docs.columns
    docs, own, restored = shielded(docs)
    kept = [i for i, n in enumerate(names) if keep_text or n != text_col]
    # the counts are the costly part: made once, in one pass over the texts
    keys = F.struct(own[id_col].alias("id"), F.coalesce(own[stratum_col], F.lit("\u0000null")).alias("stratum"))
    counted = with_counts(docs, own[text_col], [keys, *[F.col(f"__in{i}") for i in kept]]).toDF("_own", *[f"__in{i}" for i in kept], "_c")
    counted = materialise(counted.withColumn("_stratum", F.col("_own.stratum")), "quality-counts")
    values = rule_values(c)
    scored = counted.select(F.col("_own.id").alias("_id"), "_stratum", base_failed(c).alias("_failed"), F.array(*values.values()).alias("_v"))
    # strata are languages, but their number isn't proven, so no broadcast hint
    cut = materialise(certified_cutoffs(scored, labels, risk, error), "quality-cutoffs").withColumnRenamed("_stratum", "_cut_stratum")
    over = F.lit(False)
    for rule, value in values.items():
        over = over | F.coalesce(value > F.element_at(F.col("_cutoffs"), rule), F.lit(False))
    joined = counted.join(cut, F.col("_stratum") == F.col("_cut_stratum"), "left")
    verdict = F.struct(*[c[n].alias(n) for n in ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")], base_failed(c).alias("base_failed"), (~base_failed(c) & ~over).alias("kept"))
    return joined.select(*[f"__in{i}" for i in kept], verdict.alias("_quality")), [restored[i] for i in kept]


def judge(docs: DataFrame, labels: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", stratum_col: str = "lang", risk: float = RISK, error: float = ERROR, keep_text: bool = True) -> DataFrame:
    """docs (without its texts if not keep_text) with the struct column _quality (counts, base_failed, kept) added; where docs has a column of that
    name, the struct's has an underscore more.

    Null text counts as empty and fails the base rules; a text of any length counts whole; a null stratum is a stratum of its own
    ("\\u0000null"); repeated rows are judged alike; an empty table gives no rows; other columns pass through whatever their names.
    """
    out, restored = _judged(docs, labels, id_col, text_col, stratum_col, risk, error, keep_text)
    return out.select(*restored, F.col("_quality").alias(free_name("_quality", docs.columns)))


def keep_good(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """The documents that the rules keep, with their own columns; the cases are those of `judge`."""
    out, restored = _judged(docs, labels, "doc_id", "text", "lang", RISK, ERROR, True)
    return out.where("_quality.kept").select(*restored)


def op2_quality_rules(spark, sf_dir: str) -> DataFrame:
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    docs = documents(spark, sf_dir).select("doc_id", "text", "lang")
    return judge(docs, labels, keep_text=False).select("doc_id", "_quality.*")


def _sql() -> str:
    rules = {
        "symbol_share": "case when word_chars > 0 then n_symbols / word_chars else 0.0 end",
        "dup_line_share": "case when n_lines > 0 then n_dup_lines / n_lines else 0.0 end",
        "repeat_word_share": "case when n_words > 0 then n_repeat_words / n_words else 0.0 end",
        "mean_word_chars": "case when n_words > 0 then word_chars / n_words else 0.0 end",
        "capital_share": "case when word_chars > 0 then n_capitals / word_chars else 0.0 end",
    }
    ladder = ", ".join(f"('{r}', {c}::double)" for r, cs in LADDERS.items() for c in cs)
    tests = sum(map(len, LADDERS.values()))
    share = RISK / len(LADDERS)
    pick = "case rule " + " ".join(f"when '{r}' then {r}" for r in rules) + " end"
    return f"""
with parts as (
  select row_number() over () as rid, doc_id, coalesce(lang, chr(1) || 'null') as stratum, coalesce(text, '') as t from documents),
lists as (
  select *, list_filter(string_split_regex(t, '[ \\t\\n\\x0B\\f\\r]+'), lambda x: x <> '') as w,
    list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '[^ \\t\\n\\x0B\\f\\r]')) as l from parts),
wins as (
  select rid, i, w[i] || ' ' || w[i + 1] || ' ' || w[i + 2] as g from (select rid, w, unnest(range(1, len(w) - 1)) as i from lists)),
twice as (select rid, i from (select rid, i, count(*) over (partition by rid, g) as c from wins) where c > 1),
cover as (select rid, count(distinct i + o) as n from twice, (values (0), (1), (2)) as v(o) group by rid),
counts as (
  select doc_id, stratum, len(w)::bigint as n_words, length(regexp_replace(t, '[ \\t\\n\\x0B\\f\\r]', '', 'g'))::bigint as word_chars,
    (length(t) - length(regexp_replace(t, '[#*$%&|<>]', '', 'g')))::bigint as n_symbols,
    (len(l) - len(list_distinct(l)))::bigint as n_dup_lines, coalesce(n, 0)::bigint as n_repeat_words, len(l) as n_lines,
    length(t) - length(regexp_replace(t, '[A-Z]', '', 'g')) as n_capitals
  from lists left join cover using (rid)),
vals as (
  select *, n_words < 50 or 100 * n_repeat_words > 50 * n_words as base_failed, {", ".join(f"{e} as {r}" for r, e in rules.items())} from counts),
held as (select * from vals where not base_failed and doc_id in (select doc_id from labels where quality = 1)),
ladder(rule, cutoff) as (values {ladder}),
tested as (
  select stratum, rule, cutoff, count(*) as n, sum(case when {pick} > cutoff then 1 else 0 end) as k from held cross join ladder group by all),
tails as (
  select stratum, rule, cutoff, sum(exp(lgamma(n + 1) - lgamma(i + 1) - lgamma(n - i + 1) + i * ln({share}) + (n - i) * ln(1 - {share}))) as p
  from (select *, unnest(range(0, k::bigint + 1)) as i from tested where k < {share} * n) group by all),
best as (
  select stratum, rule, min(cutoff) as cut from tails
  where p <= {ERROR} / ({tests} * (select count(distinct stratum) from held)) group by all),
bad as (
  select distinct stratum, rule, cut from best)
select doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
  not base_failed and not exists (select 1 from bad where bad.stratum = vals.stratum and {pick} > cut) as kept
from vals"""


SQL = {"op2_quality_rules": _sql()}
