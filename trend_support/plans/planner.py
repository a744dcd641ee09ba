"""Choice of a method, and the cost model behind it."""

from __future__ import annotations

import math
from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import All, Lag, Near, Predicate, SinglePoint


@dataclass(frozen=True)
class Plan:
    method: str
    reason: str


def profile(points: DataFrame, by: Sequence[str] = ()) -> dict:
    """n_b, n_e, approximate distinct targets a side and the largest key, in one aggregate (and one more for keys)."""
    side = lambda s, f: f(F.when(F.col("side") == s, F.col("y")))
    row = points.agg(side("b", F.count).alias("n_b"), side("e", F.count).alias("n_e"), side("b", F.approx_count_distinct).alias("v_b"), side("e", F.approx_count_distinct).alias("v_e")).first()
    out = row.asDict()
    out["max_key_rows"] = points.groupBy(*by).count().agg(F.max("count")).first()[0] if by else out["n_b"] + out["n_e"]
    return out


def profile_windows(points: DataFrame, lag: Lag, by: Sequence[str] = ()) -> dict:
    """Mean window size of a begin and the largest halo chunk, from counts per stretch of one window width.

    A window that starts a fraction f of a stretch behind its begin's own place reaches three stretches; for begins spread evenly
    inside theirs it covers (1 - f)^2 / 2, 1/2 + f - f^2 and f^2 / 2 of them.
    """
    by = list(by)
    width = max(1, lag.hi - lag.lo + 1)
    q, f = lag.lo // width, (lag.lo % width) / width
    counts = points.groupBy(*by, F.floor(F.col("t") / width).alias("c")).agg(F.expr("count_if(side = 'b')").alias("b"), F.expr("count_if(side = 'e')").alias("e"))
    row = counts.agg(F.sum("b").alias("n_b"), F.sum("e").alias("n_e"), F.max(F.col("b") + F.col("e")).alias("m")).first()
    shares = ((1 - f) ** 2 / 2, 0.5 + f - f * f, f * f / 2)
    reach = F.explode(F.array(*[F.struct((F.col("c") - q - j).alias("at"), (F.col("e") * F.lit(share)).alias("ends")) for j, share in enumerate(shares)]))
    ends = counts.where("e > 0").select(*by, reach.alias("r")).groupBy(*by, F.col("r.at").alias("c")).agg(F.sum("r.ends").alias("ends"))
    met = counts.where("b > 0").join(ends, [*by, "c"]).agg(F.sum(F.col("b") * F.col("ends")).alias("s")).first()["s"]
    n_b = row["n_b"] or 0
    return {"n_b": n_b, "n_e": row["n_e"] or 0, "avg_window": (met or 0) / max(1, n_b), "max_chunk_rows": 3 * (row["m"] or 0)}


def choose_constrained(avg_window: float, n: int, c: float = 10) -> str:
    """Enumerate pairs while a window holds at most c * log2(n) ends, else slide."""
    return "enumerate" if avg_window <= c * math.log2(max(2, n)) else "sliding"


def choose(validity, stats: dict, error: float | None = None, costly_target: bool = False, c: float = 10) -> Plan:
    if costly_target:
        return Plan("crossed_point_draws", "the target is costly: 2N evaluations serve N^2 pairs")
    if error is not None:
        return Plan("pair_draws", "an error is given and the target is a cheap lookup")
    rules = list(validity.rules) if isinstance(validity, All) else [validity]
    kinds = {type(r) for r in rules}
    if SinglePoint in kinds:
        return Plan("single_point", "each begin has one end: an equi-join")
    if Lag in kinds:
        kind = choose_constrained(stats["avg_window"], stats["n_b"] + stats["n_e"], c)
        if kind == "enumerate":
            return Plan("small_window", f"windows hold {stats['avg_window']:.0f} ends on average, at most c log2 n")
        big = stats.get("max_chunk_rows", 0) > 2_000_000
        return Plan("dyadic" if big else "halo", "large windows; a chunk " + ("exceeds" if big else "fits") + " one task")
    if Near in kinds:
        return Plan("grid", "places by distance: cells of side r")
    if Predicate in kinds:
        return Plan("all_pairs", "a general rule admits no counting: quadratic")
    v_b, v_e = stats.get("v_b", stats["n_b"]), stats.get("v_e", stats["n_e"])
    if v_b + v_e < 0.5 * (stats["n_b"] + stats["n_e"]):
        return Plan("histogram", "targets repeat: counting them first shrinks the shuffle")
    if v_e <= 1_000_000 and stats["n_b"] > 10 * v_e:
        return Plan("broadcast", "few end values and many begins")
    return Plan("sweep", "targets hardly repeat")


def cost_model(method: str, stats: dict) -> dict:
    """Predicted row operations and shuffled rows of a method."""
    nb, ne = stats["n_b"], stats["n_e"]
    log = math.log2(max(2, ne))
    w = stats.get("avg_window", ne)
    table = {
        "all_pairs": (nb * ne, min(nb, ne)),
        "sorted_pairs": (nb * ne * math.log2(max(2, nb * ne)), nb * ne),
        "sweep": ((ne + 2 * nb) * log, ne + 2 * nb),
        "histogram": (nb + ne + (stats.get("v_e", ne) + 2 * stats.get("v_b", nb)) * log, stats.get("v_e", ne) + 2 * stats.get("v_b", nb)),
        "broadcast": (nb * log, min(ne, stats.get("v_e", ne))),
        "single_point": (nb, nb + ne),
        "small_window": (nb * w, 2 * nb + ne),
        "halo": ((nb + 2 * ne) * log, nb + 2 * ne),
        "dyadic": ((ne + 4 * nb) * log * log, (ne + 4 * nb) * log),
        "pair_draws": (stats.get("n", 0), 2 * stats.get("n", 0)),
        "crossed_point_draws": (stats.get("n", 0) * math.log2(max(2, stats.get("n", 0))), 2 * stats.get("n", 0)),
    }
    ops, moved = table[method]
    return {"method": method, "row_operations": ops, "rows_shuffled": moved}
