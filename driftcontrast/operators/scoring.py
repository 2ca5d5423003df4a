"""Which patterns to check again: scores of age, change and votes, the probability they give, and the draw."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from driftcontrast.config import Config
from driftcontrast.functions import expressions as E


def tally(votes: DataFrame) -> DataFrame:
    """(pattern_id, up, down)."""
    return votes.groupBy("pattern_id").agg(F.count_if(F.col("vote") > 0).alias("up"), F.count_if(F.col("vote") < 0).alias("down"))


def with_scores(store: DataFrame, votes: DataFrame | None, cfg: Config) -> DataFrame:
    """store with score_age, score_change, score_votes, score and phi.

    The mean score is over all patterns of both states; it comes as one row, so nothing is gathered in one partition.
    """
    if votes is None:
        voted = store.withColumns({"up": F.lit(0), "down": F.lit(0)})
    else:
        voted = store.join(tally(votes), "pattern_id", "left").fillna(0, ["up", "down"])
    scored = voted.withColumns(
        {
            "score_age": E.score_age(F.col("days_in_store"), cfg.window_panes),
            "score_change": E.score_change(F.col("support"), F.coalesce("last_pane_support", F.lit(0.0))),
            "score_votes": E.score_votes(F.col("up"), F.col("down"), cfg.v_max, cfg.v_min),
        }
    ).withColumn("score", E.total_score(cfg))
    mean = scored.agg(F.avg("score").alias("mean_score"))
    return scored.crossJoin(F.broadcast(mean)).withColumn("phi", E.phi(F.col("score"), F.col("mean_score"), cfg.phi_low, cfg.phi_high, cfg.orientation))


def expected_gap(phi: float) -> float:
    """Panes until a pattern is expected to be checked again."""
    return 1 / phi


def choose(scored: DataFrame, pane_id: int, cfg: Config) -> DataFrame:
    """scored with chosen: the draw in a pane, the same in every retry.

    Combinations are drawn by the mean score of their patterns, so that a combination is either checked as a whole or costs
    nothing; patterns are drawn one by one.
    """
    if cfg.draw == "pattern":
        return scored.withColumn("chosen", E.uniform("pattern_id", pane_id, seed=cfg.seed) < F.col("phi"))
    combos = combo_score(scored, "mean").withColumnRenamed("score", "combo_score")
    phi = E.phi(F.col("combo_score"), F.col("mean_score"), cfg.phi_low, cfg.phi_high, cfg.orientation)
    met = scored.join(F.broadcast(combos), "combo_id").withColumn("phi", phi)  # one row for each combination of features
    return met.withColumn("chosen", E.uniform("combo_id", pane_id, seed=cfg.seed) < F.col("phi"))


def drawn(rows: Iterable[tuple[str, str, int, float, float]], votes: dict[str, tuple[int, int]], pane_id: int, cfg: Config) -> tuple[set[str], float]:
    """The same for patterns that the driver holds (pattern_id, combo_id, days, support, last pane's support), without a job:
    the chosen patterns and the mean probability."""
    rows = list(rows)
    score, groups = {}, {}
    for name, combo, days, support, last in rows:
        up, down = votes.get(name, (0, 0))
        parts = E.score_age(days, cfg.window_panes), E.score_change(support, last), E.score_votes(up, down, cfg.v_max, cfg.v_min)
        score[name] = E.score_total(parts, cfg.weights)
        groups.setdefault(combo if cfg.draw == "combination" else name, []).append(name)
    mean = sum(score.values()) / len(score)
    chosen, total = set(), 0.0
    for key, own in groups.items():
        p = E.phi(sum(map(score.__getitem__, own)) / len(own), mean, cfg.phi_low, cfg.phi_high, cfg.orientation)
        total += p * len(own)
        if E.uniform_of(key, pane_id, cfg.seed) < p:
            chosen |= set(own)
    return chosen, total / len(score)


def combo_score(scored: DataFrame, how: str = "max") -> DataFrame:
    """(combo_id, score) of feature combinations."""
    return scored.groupBy("combo_id").agg((F.max("score") if how == "max" else F.avg("score")).alias("score"))


def record_vote(votes_path: str, votes: DataFrame) -> None:
    """Votes are only ever added; a down vote never takes a pattern out of the store."""
    votes.write.mode("append").parquet(votes_path)


def visible(contrasts: DataFrame, votes: DataFrame, user: str) -> DataFrame:
    """Contrasts without those that a user has voted down last."""
    last = votes.where(F.col("user_id") == user).groupBy("pattern_id").agg(F.max_by("vote", "at").alias("vote"))
    return contrasts.join(last.where("vote < 0").select("pattern_id"), "pattern_id", "left_anti")


def simulate_votes(patterns: DataFrame, pane_id: int, cfg: Config, probability: float = 0.1, user: str = "simulated") -> DataFrame:
    """With a small probability a vote for a pattern, up or down alike."""
    drawn = patterns.where(E.uniform("pattern_id", pane_id, seed=cfg.seed + 1) < probability)
    up = E.uniform("pattern_id", pane_id, seed=cfg.seed + 2) < 0.5
    return drawn.select(F.lit(user).alias("user_id"), "pattern_id", F.when(up, 1).otherwise(-1).alias("vote"), F.timestamp_seconds(F.lit(pane_id)).alias("at"))


def rank_scores(scored: DataFrame) -> DataFrame:
    """scored with score_rank within its level."""
    return scored.withColumn("score_rank", F.rank().over(W.partitionBy("level").orderBy(F.desc("score"), "pattern_id")))
