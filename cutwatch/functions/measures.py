"""Accuracy, cost and theory of the approximations, as expressions and frames.

Frames of steps come from ``operators.snapshot.prefix_conductance``: (by, rank, d, loop, a, ahat, delta, n_from,
phi_exact, phi_est).
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from cutwatch.functions.hashing import slots


def fp_rate(elements: Column, m: int, n_hashes: int = 3) -> Column:
    """Probability that a stranger tests positive in a filter of ``elements``."""
    return F.pow(1 - F.pow(F.lit(1 - 1 / m), n_hashes * elements), F.lit(n_hashes))


def expected_false_positives(universe: int | Column, elements: Column, m: int, n_hashes: int = 3) -> Column:
    return (universe - elements) * fp_rate(elements, m, n_hashes)


def relative_error(exact: Column, estimate: Column) -> Column:
    """|estimate - exact| / exact; null where exact is null or 0."""
    return F.when(exact != 0, F.abs(estimate - exact) / exact)


def bucket(exact: Column, width: float = 0.01) -> Column:
    per = round(1 / width)
    return F.floor(F.round(exact * per, 9)) / per


def error_by_bucket(df: DataFrame, width: float = 0.01, by: Sequence[str] = (), exact: str = "phi_exact", estimate: str = "phi_est") -> DataFrame:
    """(by, bucket, n, avg_rel_err)."""
    e = relative_error(F.col(exact), F.col(estimate))
    return df.filter(e.isNotNull()).groupBy(*by, bucket(F.col(exact), width).alias("bucket")).agg(F.count(F.lit(1)).alias("n"), F.avg(e).alias("avg_rel_err"))


def trend_agreement(df: DataFrame, by: Sequence[str] = ("topic",), order: str = "window_end", exact: str = "phi_exact", estimate: str = "phi_est", digits: int = 9) -> DataFrame:
    """(by, n_pairs, n_agree, n_ties): signs of change between consecutive values; ties, where the exact value stays,
    are counted apart."""
    w = W.partitionBy(*by).orderBy(order)
    sign = lambda c: F.signum(F.round(F.col(c) - F.lag(c).over(w), digits))
    s = df.select(*by, sign(exact).alias("s"), sign(estimate).alias("e")).filter("s is not null and e is not null")
    moved = F.col("s") != 0
    return s.groupBy(*by).agg(F.count_if(moved).alias("n_pairs"), F.count_if(moved & (F.col("s") == F.col("e"))).alias("n_agree"), F.count_if(~moved).alias("n_ties"))


def one_sided(df: DataFrame, by: Sequence[str] = (), exact: str = "phi_exact", estimate: str = "phi_est") -> DataFrame:
    """(by, steps, violations, max_excess): how often, and by how much, an estimate is above the exact value."""
    over = F.round(F.col(estimate) - F.col(exact), 9)
    return df.filter(over.isNotNull()).groupBy(*by).agg(F.count(F.lit(1)).alias("steps"), F.count_if(over > 0).alias("violations"), F.max(F.greatest(over, F.lit(0.0))).alias("max_excess"))


def flux(members: DataFrame, degrees: DataFrame, by: Sequence[str]) -> DataFrame:
    """(by, flux): mean in-degree over mean out-degree of the members."""
    d = members.select(*by, F.col("user").alias("v")).join(degrees, "v", "left")
    zero = lambda c: F.sum(F.coalesce(c, F.lit(0)))
    return d.groupBy(*by).agg(zero("in_deg").alias("i"), zero("out_deg").alias("o")).select(*by, F.when(F.col("o") > 0, F.col("i") / F.col("o")).alias("flux"))


def lower_bound(df: DataFrame, flux: DataFrame, by: Sequence[str], m: int, n_hashes: int = 3) -> DataFrame:
    """(by, n_members, phi_exact, phi_est, bound): the expected estimate is at least
    (1 - p(n - 1) (1 + flux)) phi, up to a constant that is taken as 0."""
    p = fp_rate(F.col("n_members") - 1, m, n_hashes)
    return df.join(flux, list(by)).select(*by, "n_members", "phi_exact", "phi_est", ((1 - p * (1 + F.col("flux"))) * F.col("phi_exact")).alias("bound"))


def _sums_before(by: Sequence[str]):
    w = W.partitionBy(*by).orderBy("rank").rowsBetween(W.unboundedPreceding, -1)
    return lambda c: F.coalesce(F.sum(c).over(w), F.lit(0))


def trend_guarantee(steps: DataFrame, by: Sequence[str]) -> DataFrame:
    """(by, rank, direction, cover, holds): where the degree condition holds, the estimate moves as the exact value.

    A fall is certain for the estimate if d * (errors before) < (degrees before) * error; a rise if it is larger.
    ``cover`` is 'strict' there, 'tie' where both sides are equal (mostly no error at all yet), which the condition
    does not cover, and 'none' elsewhere.
    """
    before = _sums_before(by)
    w = W.partitionBy(*by).orderBy("rank")
    s = steps.withColumn("left_", F.col("d") * before("delta")).withColumn("right_", before("d") * F.col("delta"))
    s = s.withColumn("x", F.round(F.col("phi_exact") - F.lag("phi_exact").over(w), 12)).withColumn("e", F.round(F.col("phi_est") - F.lag("phi_est").over(w), 12)).filter("x is not null and x <> 0 and e is not null")
    lead = F.when(F.col("x") < 0, F.col("right_") - F.col("left_")).otherwise(F.col("left_") - F.col("right_"))
    cover = F.when(lead > 0, "strict").when(lead == 0, "tie").otherwise("none")
    return s.select(*by, "rank", F.when(F.col("x") < 0, "fall").otherwise("rise").alias("direction"), cover.alias("cover"), (F.signum("x") == F.signum("e")).alias("holds"))


def increment_lemma(steps: DataFrame, by: Sequence[str]) -> DataFrame:
    """(by, rank, smaller, predicted): the estimate's increment is smaller than the exact one exactly if
    d * (phi - estimate before) < error of the step. Compared in integers over a common denominator."""
    before = _sums_before(by)
    s = steps.withColumn("d0", before("d")).withColumn("e0", before("delta")).filter("d0 > 0")
    # increment difference = errors before / degrees before - errors now / degrees now
    gap = F.col("e0") * (F.col("d0") + F.col("d")) - (F.col("e0") + F.col("delta")) * F.col("d0")
    smaller = F.round(gap, 6) < 0
    predicted = F.round(F.col("d") * F.col("e0") - F.col("delta") * F.col("d0"), 6) < 0
    return s.select(*by, "rank", smaller.alias("smaller"), predicted.alias("predicted"))


def error_identity(steps: DataFrame, by: Sequence[str]) -> DataFrame:
    """(by, rank, gap, identity): exact minus estimate equals summed errors over summed degrees."""
    w = W.partitionBy(*by).orderBy("rank").rowsBetween(W.unboundedPreceding, 0)
    return steps.select(*by, "rank", (F.col("phi_exact") - F.col("phi_est")).alias("gap"), F.when(F.col("n_from") > 0, F.sum("delta").over(w) / F.col("n_from")).alias("identity"))


def ratios(steps: DataFrame, by: Sequence[str]) -> DataFrame:
    """(by, rank, degree_ratio, error_ratio): a step's out-degree and error over the sums before it."""
    before = _sums_before(by)
    return steps.select(*by, "rank", F.try_divide(F.col("d"), before("d")).alias("degree_ratio"), F.try_divide(F.col("delta"), before("delta")).alias("error_ratio"))


def pathology(steps: DataFrame, by: Sequence[str], group: Sequence[str] = ()) -> DataFrame:
    """(group, n_steps, n_ties, n_pathological): steps that move, those whose condition is a tie, and those whose
    trend is not guaranteed."""
    g = trend_guarantee(steps, by)
    return g.groupBy(*group).agg(F.count(F.lit(1)).alias("n_steps"), F.count_if(F.col("cover") == "tie").alias("n_ties"), F.count_if(F.col("cover") == "none").alias("n_pathological"))


def escape_probability(edges: DataFrame, members: DataFrame, by: Sequence[str]) -> DataFrame:
    """(by, escape): chance that one step of a walk, begun in the set in proportion to out-degree, leaves it."""
    inside = members.select(*by, F.col("user").alias("dst")).distinct().withColumn("_in", F.lit(1))
    out = members.select(*by, F.col("user").alias("src")).distinct().join(edges, "src").join(inside, [*by, "dst"], "left")
    per = out.groupBy(*by, "src").agg(F.count(F.lit(1)).alias("d"), F.count_if(F.col("_in").isNull()).alias("o"))
    share = F.sum(F.col("d") * (F.col("o") / F.col("d"))) / F.sum("d")
    return per.groupBy(*by).agg(share.alias("escape"))


def clustering(edges: DataFrame, members: DataFrame, by: Sequence[str]) -> DataFrame:
    """(by, n_members, n_internal, density, local_clustering): edges inside over ordered pairs of members, and the mean
    share of a member's pairs of neighbours inside the set, either direction, that are neighbours too; members with
    fewer than two such neighbours count as 0. Triangles are found from their end of least (degree, id), so a hub
    does not list its pairs."""
    own = members.select(*by, "user").distinct()
    a, b = own.withColumnRenamed("user", "src"), own.withColumnRenamed("user", "dst")
    inside = a.join(edges.filter("src <> dst"), "src").join(b, [*by, "dst"])
    n_inside = inside.groupBy(*by).agg(F.count(F.lit(1)).alias("n_internal"))
    n = own.groupBy(*by).agg(F.count(F.lit(1)).alias("n_members"))
    pairs = F.col("n_members") * (F.col("n_members") - 1)
    link = inside.select(*by, F.least("src", "dst").alias("x"), F.greatest("src", "dst").alias("y")).distinct()
    ends = link.select(*by, F.col("x").alias("v")).union(link.select(*by, F.col("y").alias("v")))
    degree = ends.groupBy(*by, "v").agg(F.count(F.lit(1)).alias("k"))
    rank = lambda c: F.struct(F.col(f"k{c}").alias("k"), F.col(c).alias("v"))
    both = link.join(degree.withColumnsRenamed({"v": "x", "k": "kx"}), [*by, "x"]).join(degree.withColumnsRenamed({"v": "y", "k": "ky"}), [*by, "y"])
    up = both.select(*by, F.least(rank("x"), rank("y")).alias("lo"), F.greatest(rank("x"), rank("y")).alias("hi"))
    wedge = up.withColumnRenamed("hi", "p").join(up.withColumnRenamed("hi", "q"), [*by, "lo"]).filter("p < q")
    closed = wedge.join(up.select(*by, F.col("lo").alias("p"), F.col("hi").alias("q")), [*by, "p", "q"])
    corners = closed.select(*by, F.explode(F.array("lo.v", "p.v", "q.v")).alias("v")).groupBy(*by, "v").agg(F.count(F.lit(1)).alias("t"))
    local = degree.join(corners, [*by, "v"], "left").groupBy(*by).agg(F.sum(F.when(F.col("k") > 1, F.coalesce("t", F.lit(0)) * 2 / (F.col("k") * (F.col("k") - 1))).otherwise(0.0)).alias("local"))
    zero = lambda c: F.coalesce(c, F.lit(0))
    out = n.join(n_inside, list(by), "left").join(local, list(by), "left")
    return out.select(*by, "n_members", zero("n_internal").cast("long").alias("n_internal"), F.when(pairs > 0, zero("n_internal") / pairs).alias("density"), (zero("local") / F.col("n_members")).alias("local_clustering"))


def filter_bytes(m: int, counter_bits: int = 1) -> int:
    return -(-m * counter_bits // 8)


def triple_bytes(m: int, counter_bits: int = 2) -> int:
    return 3 * filter_bytes(m, counter_bits)


def state_bytes(n_topics: Column, m: int, counter_bits: int = 2, kind: str = "triple") -> Column:
    """Packed bytes of the filters of that many topics."""
    return n_topics * (triple_bytes(m, counter_bits) if kind == "triple" else filter_bytes(m))


def adjacency_bytes(members: DataFrame, degrees: DataFrame, by: Sequence[str]) -> DataFrame:
    """(by, bytes): 8 bytes for every in- and out-neighbour of the members."""
    d = members.select(*by, F.col("user").alias("v")).join(degrees, "v", "left")
    return d.groupBy(*by).agg((8 * F.sum(F.coalesce(F.col("in_deg") + F.col("out_deg"), F.lit(0)))).alias("bytes"))


def op_counts(members: DataFrame, degrees: DataFrame, events: DataFrame, by: Sequence[str], m: int, n_hashes: int = 3) -> DataFrame:
    """Work of one window in countable steps, a stand-in for time that does not vary: (by, n_members, n_events,
    exact_probes, filter_probes, batch_probes). An exact update probes every neighbour of a new user and recounts on
    each event; the filter method hashes once per event and ands two filters (m / 64 words each) per new user."""
    d = members.select(*by, F.col("user").alias("v")).join(degrees, "v", "left")
    size = d.groupBy(*by).agg(F.count(F.lit(1)).alias("n_members"), F.sum(F.coalesce("out_deg", F.lit(0))).alias("out_"), F.sum(F.coalesce("in_deg", F.lit(0))).alias("in_"))
    words = 2 * -(-m // 64)
    return size.join(events, list(by)).select(*by, "n_members", "n_events", (F.col("n_events") + F.col("out_") + F.col("in_")).alias("exact_probes"), (F.col("n_events") * n_hashes + F.col("n_members") * words).alias("filter_probes"), F.col("out_").alias("batch_probes"))


def fp_empirical(firsts: DataFrame, members: DataFrame, everyone: DataFrame, by: Sequence[str], m: int, n_hashes: int = 3, seed: int = 42) -> DataFrame:
    """(by, n_members, n_strangers, n_positive): vertices (v) of ``everyone`` outside a set, and those of them that test
    positive in its filter. Slots meet the filters' set slots, so only vertices that share one with a filter are seen;
    members always test positive, so they are counted off."""
    own = slots("v", m, n_hashes, seed)
    each = everyone.select("v", F.size(own).alias("want"), F.explode(own).alias("slot"))
    hit = each.join(firsts, "slot").groupBy(*by, "v", "want").agg(F.count(F.lit(1)).alias("got")).filter("got = want")
    positive = hit.groupBy(*by).agg(F.count(F.lit(1)).alias("positive"))
    known = members.select(*by, F.col("user").alias("v")).distinct().join(everyone.select("v", F.lit(1).alias("here")), "v", "left")
    sizes = known.groupBy(*by).agg(F.count(F.lit(1)).alias("n_members"), F.count("here").alias("inside"))
    total = everyone.agg(F.count(F.lit(1)).alias("total"))
    out = sizes.join(positive, list(by), "left").join(F.broadcast(total), F.lit(True))  # one row
    return out.select(*by, "n_members", (F.col("total") - F.col("inside")).alias("n_strangers"), (F.coalesce("positive", F.lit(0)) - F.col("inside")).alias("n_positive"))


def samples(df: DataFrame, by: Sequence[str], value: str = "rel_err") -> DataFrame:
    """(by, n, mean, low, high) over repeated runs."""
    return df.groupBy(*by).agg(F.count(F.lit(1)).alias("n"), F.avg(value).alias("mean"), F.min(value).alias("low"), F.max(value).alias("high"))
