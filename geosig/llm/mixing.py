"""Mixing sources to target weights: a token budget handed down a domain-language-source tree.

At every node the budget is dealt to the children by weight. A child gets no more
than its subtree can give (its tokens times ``max_epochs``); what it cannot take
goes to its siblings by their weights, and only what all siblings together cannot
take is missing at the parent, whose own siblings then get it. One pass from the
root does both, as the capacity of a child is that of its whole subtree, and the
dealing has a closed form over children sorted by capacity per weight.

A leaf's budget buys whole epochs, and of the next one a prefix of its documents in
that epoch's seeded order, up to the last document that still fits. Running token
sums come from sums of hash ranges, so no leaf, however large, is one task.

All of it is DataFrame expressions. Tokens are words. Null texts have none and are
never taken, nor are texts without words. A null domain, language or source is the
name ``none``. Weights that are not listed are 1. Rounding down loses less than one
token a child. Repeated rows count and are taken each on its own. An empty table gives
an empty result.
"""

from __future__ import annotations

from collections.abc import Mapping
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from geosig.session import cut

WORDS_A_RANGE, ROWS_A_RANGE = 4_000_000, 2_000
MOST_SENT = 100_000


@dataclass(frozen=True)
class Mixture:
    """Weights by name at each level, the share of the corpus's tokens to take, epochs at most, and the seed."""

    domains: Mapping[str, int] = field(default_factory=lambda: {"d0": 5, "d1": 3, "d2": 2})
    langs: Mapping[str, int] = field(default_factory=lambda: {"en": 4, "de": 2, "fr": 2, "es": 3})
    sources: Mapping[str, int] = field(default_factory=dict)
    percent: int = 70
    max_epochs: int = 2
    seed: int = 7


LEAF = ["domain", "lang", "source"]


def leaf_columns() -> list[Column]:
    """Domain (a source's number modulo 3 names it), language and source of a row."""
    number = F.regexp_extract(F.coalesce(F.col("source"), F.lit("")), r"([0-9]{1,9})$", 1)
    domain = F.when(number == "", F.lit("none")).otherwise(F.concat(F.lit("d"), (F.expr("try_cast(%s as int)" % "regexp_extract(coalesce(source, ''), '([0-9]{1,9})$', 1)") % 3).cast("string")))
    return [domain.alias("domain"), F.coalesce("lang", F.lit("none")).alias("lang"), F.coalesce("source", F.lit("none")).alias("source")]


def n_words(text: str = "text") -> Column:
    return F.coalesce(F.size(F.filter(F.split(F.col(text), r"[ \t-\r]+"), lambda x: x != "")), F.lit(0)).cast("long")


def _weight(name: Column, weights: Mapping[str, int]) -> Column:
    out = F.lit(1)
    for k, w in sorted(weights.items()):
        out = F.when(name == k, F.lit(int(w))).otherwise(out)
    return out.cast("long")


def deal(children: DataFrame, parent: list[str], name: str) -> DataFrame:
    """Adds ``given`` to rows (parent columns, name, weight, capacity, budget): the parent's budget dealt with capacities."""
    ratio = F.col("capacity").cast("double") / F.col("weight")
    up = Window.partitionBy(*parent).orderBy(ratio, name).rowsBetween(Window.unboundedPreceding, -1)
    rest = Window.partitionBy(*parent).orderBy(ratio, name).rowsBetween(0, Window.unboundedFollowing)
    whole = Window.partitionBy(*parent)
    wide = "decimal(19,0)"
    spread = children.withColumn("taken", F.coalesce(F.sum("capacity").over(up), F.lit(0))).withColumn("weights", F.sum("weight").over(rest))
    full = F.col("capacity").cast(wide) * F.col("weights").cast(wide) <= (F.col("budget") - F.col("taken")).cast(wide) * F.col("weight").cast(wide)
    spread = spread.withColumn("full", full)
    spread = spread.withColumn("used", F.sum(F.when(F.col("full"), F.col("capacity")).otherwise(0)).over(whole)).withColumn("open", F.sum(F.when(~F.col("full"), F.col("weight")).otherwise(0)).over(whole))
    given = F.when(F.col("full"), F.col("capacity")).otherwise(F.expr("((budget - used) * weight) div nullif(open, 0)"))
    return spread.withColumn("given", given).drop("taken", "weights", "full", "used", "open")


def leaf_budgets(leaves: DataFrame, mix: Mixture) -> DataFrame:
    """(domain, lang, source, tokens, given) from leaf totals (domain, lang, source, tokens)."""
    capacity = (F.sum("tokens") * mix.max_epochs).alias("capacity")
    total = leaves.agg(F.coalesce(F.expr(f"(sum(tokens) * {int(mix.percent)}) div 100"), F.lit(0)).alias("budget"))
    domains = leaves.groupBy("domain").agg(capacity).crossJoin(F.broadcast(total)).withColumn("weight", _weight(F.col("domain"), mix.domains)).withColumn("root", F.lit(1))
    domains = deal(domains, ["root"], "domain").select("domain", F.col("given").alias("budget"))
    langs = leaves.groupBy("domain", "lang").agg(capacity).join(domains, "domain").withColumn("weight", _weight(F.col("lang"), mix.langs))
    langs = deal(langs, ["domain"], "lang").select("domain", "lang", F.col("given").alias("budget"))
    sources = leaves.withColumn("capacity", F.col("tokens") * mix.max_epochs).join(langs, ["domain", "lang"]).withColumn("weight", _weight(F.col("source"), mix.sources))
    return deal(sources, ["domain", "lang"], "source").select(*LEAF, "tokens", "docs", "given")


def counted(docs: DataFrame) -> DataFrame:
    """(doc_id, domain, lang, source, n_tokens) of every row, written once: every step but the last reads this and no text."""
    return cut(docs.select("doc_id", *leaf_columns(), n_words().alias("n_tokens")), "counted")


def _key(mix: Mixture) -> Column:
    return F.md5(F.concat_ws(":", F.lit(str(mix.seed)), F.col("whole"), F.col("doc_id").cast("string")).cast("binary"))


def budgeted(rows: DataFrame, mix: Mixture) -> DataFrame:
    """(domain, lang, source, whole, rest, ranges): the epochs and further tokens that each leaf's budget buys, and its hash ranges."""
    leaves = cut(rows.filter("n_tokens > 0").groupBy(*LEAF).agg(F.sum("n_tokens").alias("tokens"), F.count(F.lit(1)).alias("docs")), "leaves")
    budgets = leaf_budgets(leaves, mix).withColumn("whole", F.expr("given div tokens")).withColumn("rest", F.expr("given % tokens"))
    budgets = budgets.withColumn("ranges", F.least(F.lit(16777216), F.expr(f"tokens div {WORDS_A_RANGE} + docs div {ROWS_A_RANGE} + 1")))
    return cut(budgets.select(*LEAF, "whole", "rest", "ranges"), "budgets")


def _beside(rows: DataFrame, leaves: DataFrame) -> DataFrame:
    """``rows`` joined with one row a leaf, which is broadcast while leaves are at most MOST_SENT, as their names are data."""
    return rows.join(F.broadcast(leaves) if leaves.count() <= MOST_SENT else leaves, LEAF)


def mixed(rows: DataFrame, budgets: DataFrame, mix: Mixture) -> DataFrame:
    """Rows with tokens of ``rows`` (as from ``counted``), with ``key``, ``whole`` and ``more``: epochs taken whole, and whether one more."""
    place = F.conv(F.substring("key", 1, 6), 16, 10).cast("long")
    keyed = _beside(rows.filter("n_tokens > 0"), budgets).withColumn("key", _key(mix)).withColumn("range", F.floor(place * F.col("ranges") / 16777216))
    sums = keyed.groupBy(*LEAF, "range").agg(F.sum("n_tokens").alias("sum"))
    sums = sums.select(*LEAF, "range", F.coalesce(F.sum("sum").over(Window.partitionBy(*LEAF).orderBy("range").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("before"))
    inside = Window.partitionBy(*LEAF, "range").orderBy("key", "doc_id", "n_tokens").rowsBetween(Window.unboundedPreceding, 0)
    run = keyed.join(sums, [*LEAF, "range"]).withColumn("upto", F.col("before") + F.sum("n_tokens").over(inside))
    return run.withColumn("more", F.col("upto") <= F.col("rest")).drop("rest", "ranges", "range", "before", "upto")


def mix_sources(docs: DataFrame, mix: Mixture | None = None) -> DataFrame:
    """doc_id, domain, lang, source, n_tokens, epochs of every document that is taken at least once."""
    mix = mix or Mixture()
    rows = counted(docs)
    epochs = (F.col("whole") + F.when(F.col("more"), 1).otherwise(0)).cast("long")
    return mixed(rows, budgeted(rows, mix), mix).withColumn("epochs", epochs).filter("epochs > 0").select("doc_id", *LEAF, "n_tokens", "epochs")


def take_mixture(docs: DataFrame, mix: Mixture | None = None) -> DataFrame:
    """``docs``, all columns, each row as many times as the mixture takes it.

    What a leaf's last epoch takes is a prefix of an order, so one row a leaf, the
    last row taken, tells it: texts are read where they lie and never shuffled. Rows
    that tie with the last one in key, doc_id and tokens are taken with it.
    """
    mix = mix or Mixture()
    rows = counted(docs)
    budgets = budgeted(rows, mix)
    place = F.struct("key", "doc_id", "n_tokens")
    last = mixed(rows, budgets, mix).filter("more").groupBy(*LEAF).agg(F.max(place).alias("last"))
    plan = cut(budgets.select(*LEAF, "whole").join(last, LEAF, "left"), "plan")
    own = docs.select(F.struct(*docs.columns).alias("row"), F.col("doc_id"), *leaf_columns(), n_words().alias("n_tokens"))
    taken = _beside(own.filter("n_tokens > 0"), plan).withColumn("key", _key(mix))
    epochs = F.col("whole") + F.when(F.col("last").isNotNull() & (place <= F.col("last")), 1).otherwise(0)
    return taken.withColumn("epochs", epochs.cast("long")).filter("epochs > 0").select("row", F.explode(F.expr("sequence(1L, epochs)"))).select("row.*")


def mix_sql(mix: Mixture | None = None) -> str:
    """The same result in DuckDB's SQL."""
    mix = mix or Mixture()

    def weight(name: str, weights: Mapping[str, int]) -> str:
        return "CASE " + " ".join(f"WHEN {name} = '{k}' THEN {int(w)}" for k, w in sorted(weights.items())) + " ELSE 1 END" if weights else "1"

    def dealt(source: str, parent: str, name: str) -> str:
        over = f"PARTITION BY {parent} ORDER BY capacity::DOUBLE / weight, {name}"
        return f"""SELECT *, CASE WHEN is_full THEN capacity ELSE ((budget - used) * weight) // nullif(open, 0) END AS given FROM (
          SELECT *, sum(CASE WHEN is_full THEN capacity ELSE 0 END) OVER (PARTITION BY {parent}) AS used, sum(CASE WHEN is_full THEN 0 ELSE weight END) OVER (PARTITION BY {parent}) AS open FROM (
            SELECT *, capacity::HUGEINT * sum(weight) OVER ({over} ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING)
              <= (budget - coalesce(sum(capacity) OVER ({over} ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))::HUGEINT * weight AS is_full FROM ({source})))"""

    return rf"""WITH w AS (
      SELECT doc_id, CASE WHEN regexp_extract(coalesce(source, ''), '([0-9]{{1,9}})$', 1) = '' THEN 'none' ELSE 'd' || (regexp_extract(coalesce(source, ''), '([0-9]{{1,9}})$', 1)::INT % 3)::VARCHAR END AS domain,
        coalesce(lang, 'none') AS lang, coalesce(source, 'none') AS source, coalesce(len(list_filter(string_split_regex(text, '[ \t-\r]+'), lambda x: x <> '')), 0)::BIGINT AS n_tokens FROM documents),
    leaves AS (SELECT domain, lang, source, sum(n_tokens)::BIGINT AS tokens FROM w WHERE n_tokens > 0 GROUP BY ALL),
    d AS ({dealt(f"SELECT domain, sum(tokens)::BIGINT * {mix.max_epochs} AS capacity, {weight('domain', mix.domains)} AS weight, (SELECT (sum(tokens)::BIGINT * {mix.percent}) // 100 FROM leaves) AS budget FROM leaves GROUP BY domain", "1", "domain")}),
    l AS ({dealt(f"SELECT x.*, d.given AS budget FROM (SELECT domain, lang, sum(tokens)::BIGINT * {mix.max_epochs} AS capacity, {weight('lang', mix.langs)} AS weight FROM leaves GROUP BY domain, lang) x JOIN d USING (domain)", "domain", "lang")}),
    s AS ({dealt(f"SELECT x.*, l.given AS budget FROM (SELECT domain, lang, source, tokens, tokens * {mix.max_epochs} AS capacity, {weight('source', mix.sources)} AS weight FROM leaves) x JOIN l USING (domain, lang)", "domain, lang", "source")}),
    k AS (SELECT w.*, given // tokens AS whole, given % tokens AS rest, md5('{mix.seed}:' || (given // tokens)::BIGINT || ':' || doc_id) AS key FROM w JOIN s USING (domain, lang, source) WHERE n_tokens > 0),
    r AS (SELECT *, sum(n_tokens) OVER (PARTITION BY domain, lang, source ORDER BY key, doc_id, n_tokens ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS upto FROM k)
    SELECT doc_id, domain, lang, source, n_tokens, epochs FROM (SELECT *, (whole + CASE WHEN upto <= rest THEN 1 ELSE 0 END)::BIGINT AS epochs FROM r) WHERE epochs > 0"""
