"""Mixing sources to target weights by hierarchical budgeting, in DataFrame expressions only.

A token budget goes down a domain - language - source tree by weight. A node never gets more than its subtree
can supply in `epochs` passes; what it cannot take goes to its siblings by weight, and only what a whole family
cannot take reaches the parent's siblings. Each leaf then reads seeded epochs (all its documents, ordered by a
hash of seed, epoch and id) up to its budget: a token prefix. Prefix sums are taken per hash range first, so a
leaf with a third of all rows is not summed in one task. All budgets are whole tokens; every division is exact.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from skewjoin.llm.common import Scratch

LEAF = ["domain", "lang", "source"]


@dataclass(frozen=True)
class Mix:
    """Whole-number weights; names not listed get the default of their level."""

    domains: dict[str, int] = field(default_factory=lambda: {"web": 700, "curated": 300})
    languages: dict[str, int] = field(default_factory=lambda: {"en": 400, "de": 200, "fr": 200, "es": 200})
    sources: dict[str, int] = field(default_factory=dict)
    default_domain: int = 100
    default_language: int = 100
    default_source: int = 100
    share_percent: int = 60
    epochs: int = 2
    seed: int = 17


def domain_of(source: Column) -> Column:
    """The table has no domain column: a quarter of the sources counts as curated, by the first hex digit of its MD5."""
    return F.when(F.substring(F.md5(source.cast("binary")), 1, 1).isin("0", "1", "2", "3"), "curated").otherwise("web")


def tokens_of(text: Column) -> Column:
    """Token estimate: a token for each four bytes begun; null and empty texts have none."""
    return F.coalesce(F.floor((F.octet_length(text) + 3) / 4), F.lit(0)).cast("long")


def weights(names: dict[str, int], default: int, key: str) -> Column:
    out = F.lit(default)
    for name, w in names.items():
        out = F.when(F.col(key) == name, w).otherwise(out)
    return out.cast("long")


def share_out(children: DataFrame, parents: list[str], key: str) -> DataFrame:
    """Adds `budget` to children (parents, key, cap, w, pool): pool divided by w, none above its cap.

    Children in the order of cap / w are full until the first whose share of the rest is below its cap; the rest
    goes to all from there on by cumulative rounding, so budgets add up to the pool (or to all caps).
    """
    wide = lambda c: c.cast("decimal(19,0)")
    c = children.where("w > 0").withColumn("ratio", F.col("cap") / F.col("w"))
    order = Window.partitionBy(*parents).orderBy("ratio", key)
    earlier, later = order.rowsBetween(Window.unboundedPreceding, -1), order.rowsBetween(Window.currentRow, Window.unboundedFollowing)
    c = c.withColumn("rest", F.col("pool") - F.coalesce(F.sum("cap").over(earlier), F.lit(0))).withColumn("rest_w", F.sum("w").over(later))
    c = c.withColumn("open", wide(F.col("cap")) * wide(F.col("rest_w")) > wide(F.col("w")) * wide(F.greatest("rest", F.lit(0))))
    family = Window.partitionBy(*parents)
    c = c.withColumn("pool_open", F.max(F.when(F.col("open"), F.greatest("rest", F.lit(0)))).over(family)).withColumn("w_open", F.max(F.when(F.col("open"), F.col("rest_w"))).over(family))
    c = c.withColumn("upto", F.sum(F.when(F.col("open"), F.col("w")).otherwise(0)).over(order.rowsBetween(Window.unboundedPreceding, Window.currentRow)))
    part = "cast(pool_open as decimal(19,0)) * cast({} as decimal(19,0)) div cast(w_open as decimal(19,0))"
    given = F.expr(part.format("upto")) - F.expr(part.format("(upto - w)"))
    return c.withColumn("budget", F.when(F.col("open"), given).otherwise(F.col("cap")).cast("long")).select(*parents, key, "cap", "budget")


def budgets(leaves: DataFrame, mix: Mix) -> DataFrame:
    """(domain, lang, source, supply, budget) from (domain, lang, source, supply)."""
    caps = leaves.withColumn("cap", F.col("supply") * mix.epochs)
    total = leaves.agg(F.expr(f"coalesce(sum(supply), 0) * {mix.share_percent} div 100").alias("pool"))
    d = caps.groupBy("domain").agg(F.sum("cap").alias("cap")).withColumn("w", weights(mix.domains, mix.default_domain, "domain"))
    d = share_out(d.withColumn("root", F.lit(0)).join(F.broadcast(total)), ["root"], "domain")
    la = caps.groupBy("domain", "lang").agg(F.sum("cap").alias("cap")).withColumn("w", weights(mix.languages, mix.default_language, "lang"))
    la = share_out(la.join(d.select("domain", F.col("budget").alias("pool")), "domain"), ["domain"], "lang")
    s = caps.select(*LEAF, "cap").withColumn("w", weights(mix.sources, mix.default_source, "source"))
    s = share_out(s.join(la.select("domain", "lang", F.col("budget").alias("pool")), ["domain", "lang"]), ["domain", "lang"], "source")
    return s.join(leaves, LEAF).select(*LEAF, "supply", "budget")


def facts(docs: DataFrame, doc_id: str, text: str, lang: str, source: str) -> DataFrame:
    """(doc_id, domain, lang, source, tokens): null languages and sources get names of their own."""
    named = docs.select(docs[doc_id].alias("doc_id"), F.coalesce(docs[lang], F.lit("und")).alias("lang"), F.coalesce(docs[source], F.lit("unknown")).alias("source"), tokens_of(docs[text]).alias("tokens"))
    return named.withColumn("domain", domain_of(F.col("source")))


def place(mix: Mix, epoch: Column, doc_id: str = "doc_id") -> Column:
    return F.md5(F.concat_ws(":", F.lit(str(mix.seed)), epoch.cast("string"), F.coalesce(F.col(doc_id).cast("string"), F.lit("null"))))


def select(docs: DataFrame, mix: Mix = Mix(), doc_id: str = "doc_id", text: str = "text", lang: str = "lang", source: str = "source") -> DataFrame:
    """One row for each document and epoch in the mix: (doc_id, domain, lang, source, epoch, tokens, start, taken).

    `start` is the document's place in its leaf's token stream, `taken` how many of its tokens the prefix holds
    (fewer than `tokens` for the last one only). Documents without tokens are in if the prefix reaches them.
    Repeated rows count as often as they occur; null ids are ordered like an id of their own; other columns are
    ignored; an empty table or zero weights give no rows.
    """
    scratch = Scratch(docs.sparkSession, "mix")
    all_docs = scratch.save(facts(docs, doc_id, text, lang, source))
    leaves = scratch.save(all_docs.groupBy(*LEAF).agg(F.sum("tokens").alias("supply")))
    given = scratch.save(budgets(leaves, mix).where("budget > 0"))
    passes = F.expr("explode(sequence(0, cast((budget - 1) div supply as int)))")
    rows = all_docs.join(given, LEAF).withColumn("epoch", passes).withColumn("h", place(mix, F.col("epoch")))
    rows = rows.withColumn("part", F.substring("h", 1, 3))
    stream = [*LEAF, "epoch"]
    sums = rows.groupBy(*stream, "part").agg(F.sum("tokens").alias("t"))
    earlier = Window.partitionBy(*stream).orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    sums = sums.select(*stream, "part", F.coalesce(F.sum("t").over(earlier), F.lit(0)).alias("before"))
    inside = Window.partitionBy(*stream, "part").orderBy("h", "tokens").rowsBetween(Window.unboundedPreceding, -1)
    rows = rows.withColumn("inner", F.coalesce(F.sum("tokens").over(inside), F.lit(0))).join(sums, [*stream, "part"])
    rows = rows.withColumn("start", F.col("epoch") * F.col("supply") + F.col("before") + F.col("inner")).where("start < budget")
    return rows.select("doc_id", *LEAF, "epoch", "tokens", "start", F.least("tokens", F.col("budget") - F.col("start")).alias("taken"), "h")


def keep(docs: DataFrame, mix: Mix, doc_id: str = "doc_id", text: str = "text", lang: str = "lang", source: str = "source") -> DataFrame:
    """All columns of the documents that the first epoch's prefix reaches, each once.

    A leaf's last document is kept whole, although its budget may end inside it. Rows that repeat an id stay or go
    together, as they have one place in the order; null ids are one id of their own; null texts have no tokens and stay
    if the prefix reaches them; an empty table gives no rows.

    Only each leaf's last place goes back to the table, which is then filtered as it is read: no text is shuffled
    while the table of leaves is small enough for Spark to broadcast by itself.
    """
    scratch = Scratch(docs.sparkSession, "mix")
    cuts = select(docs, mix, doc_id, text, lang, source).where("epoch = 0").groupBy(*LEAF).agg(F.max("h").alias("_last"))
    cuts = scratch.save(cuts.select(F.col("lang").alias("_l"), F.col("source").alias("_s"), "_last"))
    mine = (F.coalesce(docs[lang], F.lit("und")) == cuts["_l"]) & (F.coalesce(docs[source], F.lit("unknown")) == cuts["_s"])
    return docs.join(cuts, mine & (place(mix, F.lit(0), doc_id) <= cuts["_last"]), "left_semi")


def sql(mix: Mix = Mix()) -> str:
    """DuckDB's version of select() on the documents table, without the column h."""

    def case(names: dict[str, int], default: int, key: str) -> str:
        return "CASE " + "".join(f"WHEN {key} = '{k}' THEN {w} " for k, w in names.items()) + f"ELSE {default} END" if names else str(default)

    def level(name: str, source: str, parents: str, key: str) -> str:
        return f"""
{name}_1 AS (SELECT *, pool - coalesce(sum(cap) OVER (PARTITION BY {parents} ORDER BY cap::DOUBLE / w, {key} ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS rest,
    sum(w) OVER (PARTITION BY {parents} ORDER BY cap::DOUBLE / w, {key} ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS rest_w FROM {source} WHERE w > 0),
{name}_2 AS (SELECT *, cap::HUGEINT * rest_w > w::HUGEINT * greatest(rest, 0) AS is_open FROM {name}_1),
{name}_3 AS (SELECT *, max(CASE WHEN is_open THEN greatest(rest, 0) END) OVER (PARTITION BY {parents}) AS pool_open, max(CASE WHEN is_open THEN rest_w END) OVER (PARTITION BY {parents}) AS w_open,
    sum(CASE WHEN is_open THEN w ELSE 0 END) OVER (PARTITION BY {parents} ORDER BY cap::DOUBLE / w, {key} ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS upto FROM {name}_2),
{name} AS (SELECT *, CASE WHEN is_open THEN pool_open::HUGEINT * upto // w_open - pool_open::HUGEINT * (upto - w) // w_open ELSE cap END AS budget FROM {name}_3)"""

    return f"""WITH docs AS (SELECT doc_id, coalesce(lang, 'und') AS lang, coalesce(source, 'unknown') AS source, coalesce((strlen(text) + 3) // 4, 0) AS tokens FROM documents),
facts AS (SELECT *, CASE WHEN substr(md5(source), 1, 1) IN ('0', '1', '2', '3') THEN 'curated' ELSE 'web' END AS domain FROM docs),
leaves AS (SELECT domain, lang, source, sum(tokens)::BIGINT AS supply FROM facts GROUP BY ALL),
caps AS (SELECT *, supply * {mix.epochs} AS cap FROM leaves),
d_0 AS (SELECT 0 AS root, domain, sum(cap) AS cap, {case(mix.domains, mix.default_domain, "domain")} AS w, (SELECT coalesce(sum(supply), 0) * {mix.share_percent} // 100 FROM leaves) AS pool FROM caps GROUP BY domain),
{level("d", "d_0", "root", "domain")},
l_0 AS (SELECT x.domain, lang, sum(x.cap) AS cap, {case(mix.languages, mix.default_language, "lang")} AS w, any_value(d.budget) AS pool FROM caps x JOIN d USING (domain) GROUP BY x.domain, lang),
{level("l", "l_0", "domain", "lang")},
s_0 AS (SELECT x.domain, x.lang, source, x.supply, x.cap, {case(mix.sources, mix.default_source, "source")} AS w, l.budget AS pool FROM caps x JOIN l USING (domain, lang)),
{level("s", "s_0", "domain, lang", "source")},
passes AS (SELECT f.*, s.supply, s.budget, unnest(range(0, ((s.budget - 1) // s.supply)::BIGINT + 1)) AS epoch FROM facts f JOIN s USING (domain, lang, source) WHERE s.budget > 0),
placed AS (SELECT *, md5('{mix.seed}:' || epoch || ':' || coalesce(doc_id::VARCHAR, 'null')) AS h FROM passes),
summed AS (SELECT *, epoch * supply + coalesce(sum(tokens) OVER (PARTITION BY domain, lang, source, epoch ORDER BY h, tokens ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS start FROM placed)
SELECT doc_id, domain, lang, source, epoch::INTEGER AS epoch, tokens::BIGINT AS tokens, start::BIGINT AS start, least(tokens, budget - start)::BIGINT AS taken FROM summed WHERE start < budget"""
