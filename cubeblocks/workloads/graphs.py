"""The measure graphs of the experiments, on the given tables."""

from __future__ import annotations

from ..dsl import parse_graph
from ..graph import MeasureGraph
from ..schema import Grain, Offset
from .cubes import CONV, DOCS, EV, SALES, SYNTH


def running_example() -> MeasureGraph:
    """Medians per minute and hour, their ratio, and its average over ten minutes."""
    g = parse_graph(
        """
        m1 @ E:type,T:minute = median(value)
        m2 @ E:type,T:hour = median(k)
        m3 @ E:type,T:minute = m1 / nullif(m2, 0) using same:m1, parent:m2
        """,
        EV,
    )
    return g.from_siblings("m4", "avg", "m3", {"T": Offset(0, 9)})


def q1_events() -> MeasureGraph:
    return parse_graph(
        """
        q1_a @ E:type,T:minute = count(1)
        q1_b @ E:type,T:hour = median(value)
        q1_c @ E:type,T:hour,U:u16 = sum(value)
        """,
        EV,
    )


def q1_sales() -> MeasureGraph:
    return parse_graph(
        """
        q1s_a @ B:part,S:day = sum(l_extendedprice)
        q1s_b @ B:part,O:day = avg(l_discount)
        q1s_c @ B:part,L:nation,O:month = count(1)
        """,
        SALES,
    )


def q2() -> MeasureGraph:
    return parse_graph(
        """
        q2_day @ C:customer,O:day = sum(l_extendedprice)
        q2_month @ C:customer,O:month = avg children q2_day
        """,
        SALES,
    )


def q3() -> MeasureGraph:
    return parse_graph(
        """
        q3_f1 @ B:part,S:day = sum(l_extendedprice)
        q3_f2 @ B:part,S:day = count(1)
        q3_g1 @ B:part,S:month = max children q3_f1
        q3_g2 @ B:part,S:month = avg children q3_f2
        q3_s1 @ B:brand,S:month = sum children q3_g1
        q3_s2 @ B:brand,S:month = sum children q3_g2
        q3_top = q3_s1 / nullif(q3_s2, 0) of q3_s1, q3_s2
        """,
        SALES,
    )


def q4() -> MeasureGraph:
    return parse_graph(
        """
        q4_avg @ L:supplier,S:month = avg(l_extendedprice)
        q4_day @ L:supplier,S:day = sum(l_extendedprice)
        q4_top @ L:supplier,S:month = q4_avg / nullif(q4_day, 0) using same:q4_avg, children:q4_day
        """,
        SALES,
    )


def q5(hours: int = 6) -> MeasureGraph:
    g = parse_graph("q5_n @ E:type,T:hour = count(1)", EV)
    return g.from_siblings("q5_prev", "sum", "q5_n", {"T": Offset(-hours, -1)})


def q6() -> MeasureGraph:
    g = parse_graph(
        """
        q6_n @ E:type,T:minute = count(1)
        q6_s @ E:type,T:minute = sum(value)
        q6_mean = q6_s / nullif(q6_n, 0) of q6_s, q6_n
        q6_peak @ E:type,T:hour = max children q6_mean
        q6_share @ E:type,T:minute = q6_mean / nullif(q6_peak, 0) using same:q6_mean, parent:q6_peak
        q6_hour @ E:type,T:hour = avg children q6_share
        """,
        EV,
    )
    return g.from_siblings("q6_top", "avg", "q6_hour", {"T": Offset(-24, 0)})


def ds(i: int) -> MeasureGraph:
    """One basic measure from coarse (0) to fine (2) and two composites: what early aggregation saves falls with i."""
    grain = [Grain.of(F="flag", S="year"), Grain.of(L="supplier", S="month"), Grain.of(B="part", S="day")][i]
    top = [Grain.of(F="flag"), Grain.of(L="supplier", S="year"), Grain.of(B="brand", S="month")][i]
    g = MeasureGraph(SALES).basic(f"ds{i}_sum", grain, "sum", "l_extendedprice")
    return g.from_children(f"ds{i}_max", top, "max", f"ds{i}_sum").from_parent(f"ds{i}_of", grain, f"ds{i}_max").combine(f"ds{i}_share", grain, f"ds{i}_sum / nullif(ds{i}_of, 0)", [("same", f"ds{i}_sum"), ("same", f"ds{i}_of")])


def ds_events() -> MeasureGraph:
    """The three granularities of early aggregation on events: per day, hour and minute."""
    g = MeasureGraph(EV)
    for i, at in enumerate(("day", "hour", "minute")):
        grain = Grain.of(E="type", T=at)
        g = g.basic(f"dse{i}_sum", grain, "sum", "value").from_children(f"dse{i}_max", Grain.of(E="type"), "max", f"dse{i}_sum").from_parent(f"dse{i}_of", grain, f"dse{i}_max")
        g = g.combine(f"dse{i}_share", grain, f"dse{i}_sum / nullif(dse{i}_of, 0)", [("same", f"dse{i}_sum"), ("same", f"dse{i}_of")])
    return g


def more_aggregates() -> MeasureGraph:
    """The remaining aggregates that have one answer in every engine."""
    return parse_graph(
        """
        ag_skew @ E:type,T:day = skewness(value)
        ag_kurt @ E:type,T:day = kurtosis_pop(value)
        ag_varp @ E:type,T:day = variance_pop(value)
        ag_stdp @ E:type,T:day = stddev_pop(value)
        ag_p10 @ E:type,T:day = p10(value)
        ag_p99 @ E:type,T:day = p99(value)
        ag_prod @ E:type,T:day = geo_mean(value + 1)
        ag_band @ E:type,T:day = count_if(value > 100)
        ag_xor @ E:type,T:day = bit_xor(k)
        ag_and @ E:type,T:day = bit_and(k)
        ag_or @ E:type,T:day = bit_or(k)
        ag_users @ E:type,T:day = count_distinct(user_id)
        """,
        EV,
    )


def pair_aggregates() -> MeasureGraph:
    """Aggregates of two values."""
    return parse_graph(
        """
        pr_corr @ E:type,T:day = corr(value, k)
        pr_covp @ E:type,T:day = covar_pop(value, k)
        pr_covs @ E:type,T:day = covar_samp(value, k)
        pr_slope @ E:type,T:day = slope(value, k)
        pr_first @ E:type,T:day = first_by(event_id, ts)
        pr_last @ E:type,T:day = last_by(event_id, ts)
        """,
        EV,
    )


def all_before() -> MeasureGraph:
    """What came before each hour, without a lower end."""
    g = parse_graph("ab_n @ E:type,T:hour = count(1)\nab_max @ E:type,T:hour = max(k)\n", EV)
    return g.from_before("ab_total", "sum", "ab_n", "T").from_before("ab_hours", "count", "ab_n", "T").from_before("ab_peak", "max", "ab_max", "T")


def shared() -> MeasureGraph:
    """The same values at two granularities, besides one that has no finer twin."""
    return parse_graph(
        """
        sh_n @ E:type,T:minute = count(1)
        sh_max @ E:type,T:minute = max(value)
        sh_hour_n @ E:type,T:hour = count(1)
        sh_hour_max @ E:type,T:hour = max(value)
        sh_day_n @ E:type,T:day = count(1)
        """,
        EV,
    )


def mixed_siblings() -> MeasureGraph:
    """One measure over its own region, its parent and its siblings."""
    g = parse_graph("mx_n @ E:type,T:minute = count(1)\nmx_hour @ E:type,T:hour = count(1)\n", EV)
    return g.combine("mx_top", Grain.of(E="type", T="minute"), "mx_n / nullif(mx_hour, 0)", [("siblings", "mx_n"), ("parent", "mx_hour")], agg="sum", offsets={"mx_n": {"T": Offset(-5, 0)}})


def value_bands() -> MeasureGraph:
    """A level of bands: records of a band per type and day, and the band's share of the day."""
    g = parse_graph("vb_n @ E:type,T:day,V:band = count(1)\nvb_all @ E:type,T:day = sum children vb_n\n", EV)
    return g.from_parent("vb_of", Grain.of(E="type", T="day", V="band"), "vb_all").combine("vb_share", Grain.of(E="type", T="day", V="band"), "vb_n / nullif(vb_of, 0)", [("same", "vb_n"), ("same", "vb_of")])


def apart() -> MeasureGraph:
    """Two unconnected parts: a window over hours of each type, and a count per user."""
    g = parse_graph("pa_n @ E:type,T:hour = count(1)\npu_n @ U:user = count(1)\npu_sum @ U:u16 = sum children pu_n\n", EV)
    return g.from_siblings("pa_near", "avg", "pa_n", {"T": Offset(-2, 2)})


def docs_quality() -> MeasureGraph:
    g = parse_graph("dq_sum @ G:lang,N:k = sum(quality)\ndq_n @ G:lang,N:k = count(quality)\n", DOCS)
    o = {"N": Offset(-1, 1)}
    return g.from_siblings("dq_near_sum", "sum", "dq_sum", o).from_siblings("dq_near_n", "sum", "dq_n", o).same("dq_rate", "dq_near_sum / nullif(dq_near_n, 0)", ["dq_near_sum", "dq_near_n"])


def conv_trend() -> MeasureGraph:
    g = parse_graph("ct_len @ V:conv,T:turn = avg(length(text))", CONV)
    return g.from_siblings("ct_trend", "avg", "ct_len", {"T": Offset(-2, 0)})


def part_sizes() -> MeasureGraph:
    g = parse_graph("ps_price @ Z:size,L:nation = avg(p_retailprice)", SALES)
    return g.from_siblings("ps_near", "avg", "ps_price", {"Z": Offset(-3, 3)})


def two_ranges() -> MeasureGraph:
    """Siblings along two attributes, the region itself left out."""
    g = parse_graph("tr_n @ Z:size,S:year = count(1)", SALES)
    return g.from_siblings("tr_near", "sum", "tr_n", {"Z": Offset(-1, 1, False), "S": Offset(-1, 0, False)})


def synth_window(width: int = 24) -> MeasureGraph:
    g = parse_graph("sw_n @ A1:l4,T1:hour = sum(x)", SYNTH)
    return g.from_siblings("sw_top", "avg", "sw_n", {"T1": Offset(-width, 0)})
