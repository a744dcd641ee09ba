"""support(df, claim) and estimate(df, claim): a claim bound to a table, and the method that fits it.

A claim's validity is one rule or All of several. Match becomes the key, BeginOn a
filter of begins, one more rule decides the method (plans.planner). Targets are scaled to whole numbers
(scale), positions are whole numbers already or dates and timestamps (days, microseconds).
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .model import All, BeginOn, Claim, Lag, Match, Near, NoConstraint, Predicate, RankLag, SinglePoint, Statement
from .operators import constrained, exact, sampling
from .plans import planner


def bind(df: DataFrame, claim: Claim, scale: int = 1, point_id: str | None = None) -> DataFrame:
    """Points of both regions: keys, side, t, id, y, w and the columns that rules name. Missing targets are left out."""
    schema = claim.points
    schema.check(df)
    kinds = dict(df.dtypes)
    order = schema.trend[0]
    place = F.col(order)
    if kinds[order] == "date":
        place = F.datediff(place, F.lit("1970-01-01"))
    elif kinds[order].startswith("timestamp"):
        place = F.unix_micros(place.cast("timestamp"))
    tagged = claim.region.tag(df)
    for rule in _rules(claim.validity):
        if isinstance(rule, BeginOn):
            tagged = tagged.where((F.col("side") == "e") | F.weekday(rule.column).isin(*rule.weekdays))
    named = {c: F.col(c) for rule in _rules(claim.validity) if isinstance(rule, Near) for c in rule.keys}
    named |= {c: F.col(c) for c in [*schema.match, *_match_keys(claim)]}
    y = F.round(F.col(schema.target) * scale).cast("long")
    w = F.col(schema.weight).cast("long") if schema.weight else F.lit(1).cast("long")
    ident = F.col(point_id) if point_id else F.xxhash64(*[F.col(c) for c in df.columns])
    return tagged.select(*[c.alias(n) for n, c in named.items()], "side", place.cast("long").alias("t"), ident.alias("id"), y.alias("y"), w.alias("w")).where("y is not null")


def _rules(validity) -> list:
    return list(validity.rules) if isinstance(validity, All) else [validity]


def _match_keys(claim: Claim) -> list[str]:
    return [k for rule in _rules(claim.validity) if isinstance(rule, Match) for k in rule.keys]


def _deciding(claim: Claim):
    """The one rule, if any, that is neither a key nor a filter of begins."""
    rest = [r for r in _rules(claim.validity) if not isinstance(r, (Match, BeginOn, NoConstraint))]
    if len(rest) > 1:
        raise ValueError("one of SinglePoint, Lag, RankLag, Near and Predicate at most; write the others into a Predicate")
    return rest[0] if rest else NoConstraint()


def _scaled(stmt: Statement, scale: int) -> Statement:
    end = lambda x: None if x is None else round(x * scale)
    return Statement(end(stmt.lo), end(stmt.hi), stmt.bounds)


def support(df: DataFrame, claim: Claim, method: str = "auto", by: Sequence[str] | None = None, scale: int = 1, point_id: str | None = None) -> DataFrame:
    """(keys, hits, pairs, support, method). by=None sums over the keys of Match rules, by=[..] reports each."""
    points, stmt, rule = bind(df, claim, scale, point_id), _scaled(claim.statement, scale), _deciding(claim)
    keys = list(dict.fromkeys([*(by or []), *_match_keys(claim)]))
    if method == "auto":
        if isinstance(rule, RankLag):
            points, rule = constrained.in_ranks(points, keys), Lag(rule.lo, rule.hi)
        stats = planner.profile(points, keys)
        if isinstance(rule, Lag):
            stats |= planner.profile_windows(points, rule, keys)
        method = planner.choose(rule, stats).method
    elif isinstance(rule, RankLag):
        points, rule = constrained.in_ranks(points, keys), Lag(rule.lo, rule.hi)
    run = {
        "single_point": lambda: constrained.support_single_point(points, stmt, F.col("t") + rule.shift, keys),
        "small_window": lambda: constrained.support_small_window(points, stmt, rule, keys),
        "halo": lambda: constrained.support_halo(points, stmt, rule, keys),
        "dyadic": lambda: constrained.support_dyadic(points, stmt, rule, keys),
        "grid": lambda: constrained.support_near(points, stmt, rule, keys),
        "all_pairs": lambda: exact.support_all_pairs(points, stmt, keys, _condition(rule)),
        "sorted_pairs": lambda: exact.support_sorted_pairs(points, stmt, keys),
    }.get(method, lambda: exact.support_cumulative(points, stmt, keys, method))
    free = ("histogram", "sweep", "broadcast", "scan_filter", "sorted_pairs")
    if method in free and not isinstance(rule, NoConstraint):
        raise ValueError(f"{method} knows no {type(rule).__name__}")
    got = run()
    if by is None and keys:
        got = exact.support_row(got.agg(F.sum("hits").alias("hits"), F.sum("pairs").alias("pairs")))
    return got.withColumn("method", F.lit(method))


def _condition(rule):
    if isinstance(rule, Predicate):
        return F.expr(rule.expr)
    if isinstance(rule, Lag):
        return (F.col("e_t") - F.col("b_t")).between(rule.lo, rule.hi)
    if isinstance(rule, SinglePoint):
        return F.col("e_t") == F.col("b_t") + rule.shift
    if isinstance(rule, Near):
        return sum([(F.col(f"e_{c}") - F.col(f"b_{c}")) * (F.col(f"e_{c}") - F.col(f"b_{c}")) for c in rule.keys], F.lit(0)) <= rule.r * rule.r
    return None


def estimate(df: DataFrame, claim: Claim, n: int | None = None, err: float | None = None, alpha: float = 0.05, design: str = "pair_uniform", seed: int = 42, costly_target: bool = False, scale: int = 1, point_id: str | None = None) -> DataFrame:
    """Sampled support (support, err, n, oracle_calls): pair draws, or crossed point draws where the target is costly and nothing constrains pairs.

    n draws, or as many as the half width `err` needs at 1 - alpha.
    """
    points, stmt, rule = bind(df, claim, scale, point_id), _scaled(claim.statement, scale), _deciding(claim)
    if (n is None) == (err is None):
        raise ValueError("give n or err")
    n = n or sampling.budget_for(err, alpha)
    keys = _match_keys(claim)
    if isinstance(rule, RankLag):
        points, rule = constrained.in_ranks(points, keys), Lag(rule.lo, rule.hi)
    if isinstance(rule, Lag):
        return sampling.support_pair_sample(points, stmt, n, alpha, seed, lag=rule, by=keys, design=design)
    if keys or not isinstance(rule, NoConstraint):
        raise ValueError("draws are made without a rule, or under a lag")
    if costly_target:
        return sampling.support_point_sample(points, stmt, n, seed)
    return sampling.support_pair_sample(points, stmt, n, alpha, seed)
