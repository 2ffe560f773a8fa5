"""Synonym rules: where they apply in entities, and which of them go together."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..session import ship

ALTERNATIVE = "array<struct<rule_id:bigint,direction:string,replacement:array<string>>>"
SITES = f"entity_id long, start int, stop int, weight int, alternatives {ALTERNATIVE}"


def normalize_rules(rules: DataFrame) -> DataFrame:
    """Without empty sides, rules from a side to itself, and repeats of an unordered pair; the least rule_id stays."""
    ok = rules.where("size(lhs) > 0 AND size(rhs) > 0 AND lhs <> rhs")
    pair = Window.partitionBy(F.least("lhs", "rhs"), F.greatest("lhs", "rhs")).orderBy("rule_id")
    return ok.withColumn("_k", F.row_number().over(pair)).where("_k = 1").drop("_k")


def applicable_rules(entities: DataFrame, rules: DataFrame) -> DataFrame:
    """(entity_id, rule_id, direction, start, stop, replacement): every place where a side of a rule stands in an entity.

    An equi-join on the first token; whether rules are broadcast is left to their measured size.
    """
    side = lambda d, a, b: rules.select("rule_id", F.lit(d).alias("direction"), F.col(a).alias("match"), F.col(b).alias("replacement"))
    both = side("lr", "lhs", "rhs").unionByName(side("rl", "rhs", "lhs")).where("size(match) > 0").withColumn("first", F.element_at("match", 1))
    at = entities.select("entity_id", "tokens", F.posexplode("tokens").alias("start", "first"))
    hit = at.join(both, "first").where(F.slice("tokens", F.col("start") + 1, F.size("match")) == F.col("match"))
    return hit.select("entity_id", "rule_id", "direction", "start", (F.col("start") + F.size("match")).alias("stop"), "replacement")


def rule_sites(applicable: DataFrame) -> DataFrame:
    """One row per span of an entity that some rule rewrites; weight is the number of ways."""
    alternative = F.struct("rule_id", "direction", "replacement")
    return applicable.groupBy("entity_id", "start", "stop").agg(F.count("*").cast("int").alias("weight"), F.array_sort(F.collect_list(alternative)).alias("alternatives"))


def site_edges(sites: DataFrame) -> DataFrame:
    """Pairs of sites of an entity that don't overlap, each pair once."""
    a, b = sites.select("entity_id", F.col("start").alias("a_start"), F.col("stop").alias("a_stop")), sites.select("entity_id", F.col("start").alias("b_start"), F.col("stop").alias("b_stop"))
    return a.join(b, "entity_id").where("a_stop <= b_start")


def select_sites(sites: DataFrame, policy: str = "greedy") -> DataFrame:
    """(entity_id, sites): sites that are used together, by start.

    greedy takes the heaviest (then leftmost, then shortest) that fits what it has;
    exact takes the heaviest set of disjoint spans; all keeps every site, also
    overlapping ones, among which derive.derive_all chooses.
    """
    if policy == "exact":
        ship(sites.sparkSession)
        return sites.groupBy("entity_id").applyInPandas(_exact, f"entity_id long, sites array<struct<start:int,stop:int,weight:int,alternatives:{ALTERNATIVE}>>")
    gathered = sites.groupBy("entity_id").agg(F.collect_list(F.struct((-F.col("weight")).alias("w"), "start", "stop", "weight", "alternatives")).alias("s"))
    short = lambda s: F.struct(s["start"].alias("start"), s["stop"].alias("stop"), s["weight"].alias("weight"), s["alternatives"].alias("alternatives"))
    every = F.transform(F.array_sort("s"), short)
    if policy == "all":
        return gathered.select("entity_id", F.array_sort(every).alias("sites"))
    if policy != "greedy":
        raise ValueError(f"no policy {policy}")
    fits = lambda acc, s: ~F.exists(acc, lambda o: (o["start"] < s["stop"]) & (s["start"] < o["stop"]))
    chosen = F.aggregate("every", F.slice("every", F.lit(1), F.lit(0)), lambda acc, s: F.when(fits(acc, s), F.concat(acc, F.array(s))).otherwise(acc))
    return gathered.select("entity_id", every.alias("every")).select("entity_id", F.array_sort(chosen).alias("sites"))


def best_spans(spans: list[tuple[int, int, int]]) -> list[int]:
    """Numbers of the spans (start, stop, weight) of the heaviest disjoint set, by weighted interval scheduling."""
    order = sorted(range(len(spans)), key=lambda k: (spans[k][1], spans[k][0]))
    best: list[tuple[int, list[int]]] = [(0, [])]
    for n, k in enumerate(order):
        start, _, w = spans[k]
        free = sum(1 for j in order[:n] if spans[j][1] <= start)
        with_k = (best[free][0] + w, [*best[free][1], k])
        best.append(with_k if with_k[0] > best[-1][0] else best[-1])
    return sorted(best[-1][1], key=lambda k: spans[k][0])


def _exact(pdf: pd.DataFrame) -> pd.DataFrame:
    rows = pdf[["start", "stop", "weight", "alternatives"]].to_dict("records")
    keep = best_spans([(r["start"], r["stop"], r["weight"]) for r in rows])
    plain = [{"start": rows[k]["start"], "stop": rows[k]["stop"], "weight": rows[k]["weight"], "alternatives": [dict(a) | {"replacement": list(a["replacement"])} for a in rows[k]["alternatives"]]} for k in keep]
    return pd.DataFrame({"entity_id": [pdf["entity_id"].iloc[0]], "sites": [plain]})


def greedy_spans(spans: list[tuple[int, int, int]]) -> list[int]:
    """The greedy choice in plain Python, for tests."""
    out: list[int] = []
    for k in sorted(range(len(spans)), key=lambda k: (-spans[k][2], spans[k][0], spans[k][1])):
        if all(spans[j][1] <= spans[k][0] or spans[k][1] <= spans[j][0] for j in out):
            out.append(k)
    return sorted(out, key=lambda k: spans[k][0])


def combinations(n_tokens: int, spans: list[tuple[int, int]]) -> Iterator[tuple[int, ...]]:
    """Every set of disjoint spans, for the policy that keeps all, on small inputs."""

    def walk(k: int, end: int, taken: tuple[int, ...]) -> Iterator[tuple[int, ...]]:
        if k == len(order):
            yield taken
            return
        yield from walk(k + 1, end, taken)
        if spans[order[k]][0] >= end:
            yield from walk(k + 1, spans[order[k]][1], (*taken, order[k]))

    order = sorted(range(len(spans)), key=lambda k: spans[k])
    yield from walk(0, 0, ())
