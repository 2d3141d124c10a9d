"""Mixing sources to target weights by hierarchical budgeting, with DataFrame functions only.

A budget of tokens flows down a tree of domain, language and source. A node's children share its budget by their weights; a
child that can't use its share (its tokens times ``max_epochs``) is filled, and what it leaves goes to its siblings by their
weights. A subtree can use what its leaves can use together, so a shortage is made good among siblings first and reaches an
ancestor only when all of them are full. Each leaf then takes whole epochs and, of its last epoch, the documents that start
before the rest of its budget in an order that the seed and the epoch shuffle.

All amounts are whole numbers of words. Sums along a leaf's order are taken in two steps (hash buckets, then inside them),
so no task holds a leaf. Only the number of rows reaches the driver.

Defined cases: null or empty texts have 0 tokens and cost nothing; null ``lang`` or ``source`` is the name ``unknown``; weight 0
takes a subtree out; a budget over what the corpus can give takes every epoch of everything; repeated rows count each;
an empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from basketflow.llm.common import DOC_COLUMNS, WORD, documents
from basketflow.session import cut

#: Parameters of the registered query and of the pipeline's stage.
DOMAIN_WEIGHTS = {"domain0": 4, "domain1": 3, "domain2": 2, "domain3": 1}
LANG_WEIGHTS = {"en": 3, "de": 2, "fr": 2, "es": 1}
SOURCE_WEIGHTS: dict[str, int] = {}
MAX_EPOCHS, SEED, OF_ALL = 4, 17, 1.0
MOST_BROADCAST, SALTS = 100_000, 64
LEVELS = ("domain", "lang_node", "source_node")


def domain_of(source: Column) -> Column:
    """The default domain: a source's trailing number modulo 4."""
    digits = F.regexp_extract(F.coalesce(source, F.lit("")), "([0-9]{1,9})$", 1)
    return F.when(digits == "", F.lit("unknown")).otherwise(F.concat(F.lit("domain"), (F.when(digits != "", digits).cast("long") % 4).cast("string")))


def _weight(node: str, weights: dict[str, int]) -> Column:
    table = F.coalesce(*[F.when(F.col(node) == k, F.lit(v)) for k, v in weights.items()], F.lit(1)) if weights else F.lit(1)
    return table.cast("long")


def shares(children: DataFrame, parents: list[str], node: str) -> DataFrame:
    """Water-filling of ``budget`` among the children of each parent: columns cap, weight, budget in; budget out is the child's."""
    by = Window.partitionBy(*parents).orderBy(F.col("ratio"), F.col(node))
    before, after = by.rowsBetween(Window.unboundedPreceding, -1), by.rowsBetween(0, Window.unboundedFollowing)
    ranked = children.where("weight > 0").withColumn("ratio", F.col("cap").cast("double") / F.col("weight"))
    ranked = ranked.withColumn("filled", F.coalesce(F.sum("cap").over(before), F.lit(0))).withColumn("open_weight", F.sum("weight").over(after))
    full = F.col("cap").cast("double") * F.col("open_weight") <= (F.col("budget") - F.col("filled")).cast("double") * F.col("weight")
    ranked = ranked.withColumn("full", full)
    everyone = Window.partitionBy(*parents)
    ranked = ranked.withColumn("spent", F.coalesce(F.sum(F.when(F.col("full"), F.col("cap"))).over(everyone), F.lit(0)))
    ranked = ranked.withColumn("sharing", F.coalesce(F.sum(F.when(~F.col("full"), F.col("weight"))).over(everyone), F.lit(0)))
    part = F.floor((F.col("budget") - F.col("spent")).cast("double") * F.col("weight") / F.col("sharing").cast("double")).cast("long")
    return ranked.withColumn("budget", F.when(F.col("full"), F.col("cap")).otherwise(F.least(part, F.col("cap"))))


def budgets(leaves: DataFrame, total: Column, max_epochs: int, domain_weights: dict, lang_weights: dict, source_weights: dict) -> DataFrame:
    """(domain, lang_node, source_node, tokens, budget) from (domain, lang_node, source_node, tokens)."""
    caps = leaves.withColumn("cap", F.col("tokens") * max_epochs)
    level, parents = caps.agg(total.cast("long").alias("budget")), []
    for node, weights in zip(LEVELS, (domain_weights, lang_weights, source_weights), strict=True):
        sums = caps.groupBy(*parents, node).agg(F.sum("cap").alias("cap"), F.sum("tokens").alias("tokens")).withColumn("weight", _weight(node, weights))
        children = sums.join(level, parents) if parents else sums.crossJoin(F.broadcast(level))  # one row
        out = shares(children, parents or [F.lit(0)], node)
        parents = [*parents, node]
        level = out.select(*parents, "budget") if node != LEVELS[-1] else out.select(*parents, "tokens", "budget")
    return level


def _with_plan(rows: DataFrame, plan: DataFrame) -> DataFrame:
    """Rows beside their leaf's plan. The plan has a row for each leaf of the tree: counted, and broadcast up to
    ``MOST_BROADCAST`` rows; beyond that both sides are salted, so that a leaf with much of the table is no single task."""
    if plan.count() <= MOST_BROADCAST:
        return rows.join(F.broadcast(plan), list(LEVELS))
    salted = plan.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    return rows.withColumn("salt", F.pmod(F.xxhash64("doc_id"), F.lit(SALTS)).cast("int")).join(salted, [*LEVELS, "salt"]).drop("salt")


def mix(docs: DataFrame, of_all: float = OF_ALL, max_epochs: int = MAX_EPOCHS, seed: int = SEED, domain_weights: dict = DOMAIN_WEIGHTS, lang_weights: dict = LANG_WEIGHTS, source_weights: dict = SOURCE_WEIGHTS, domain: Column | None = None, keep: tuple[str, ...] = ()) -> DataFrame:
    """The chosen (document, epoch) rows: doc_id, domain, lang_node, source_node, epoch, n_tokens, and ``keep``.

    The budget is ``of_all`` times the corpus's tokens. Without text columns in ``keep`` no text is shuffled.
    """
    d = documents(docs)
    rows = d.select(
        "doc_id", *[c for c in keep if c != "doc_id"],
        (F.col("source").isNull() if domain is None else F.lit(False)).alias("_"),
        (domain if domain is not None else domain_of(F.col("source"))).alias("domain"), F.coalesce("lang", F.lit("unknown")).alias("lang_node"), F.coalesce("source", F.lit("unknown")).alias("source_node"),
        F.coalesce(F.regexp_count(F.col("text"), F.lit(WORD)), F.lit(0)).cast("long").alias("n_tokens"),
    ).drop("_")
    rows = cut(rows)
    leaves = cut(rows.groupBy(*LEVELS).agg(F.sum("n_tokens").alias("tokens"), F.count(F.lit(1)).alias("n")))
    total = F.floor(F.sum("tokens") * F.lit(float(of_all)))
    plan = budgets(leaves.drop("n"), total, max_epochs, domain_weights, lang_weights, source_weights)
    plan = cut(plan.select(*LEVELS, F.when(F.col("tokens") > 0, F.floor(F.col("budget") / F.col("tokens"))).otherwise(F.lit(1)).cast("long").alias("full"), F.when(F.col("tokens") > 0, F.col("budget") % F.col("tokens")).otherwise(F.lit(0)).alias("rest")))
    digits = 2 if (leaves.agg(F.max("n")).first()[0] or 0) < 20_000_000 else 4
    drawn = _with_plan(rows, plan).withColumn("at", F.md5(F.concat_ws("|", F.lit(seed), "full", "doc_id").cast("binary"))).withColumn("bucket", F.substring("at", 1, digits))
    sums = drawn.groupBy(*LEVELS, "bucket").agg(F.sum("n_tokens").alias("w"))
    before = Window.partitionBy(*LEVELS).orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    offsets = sums.select(*LEVELS, "bucket", F.coalesce(F.sum("w").over(before), F.lit(0)).alias("offset"))
    inside = Window.partitionBy(*LEVELS, "bucket").orderBy("at", "n_tokens").rowsBetween(Window.unboundedPreceding, -1)
    placed = drawn.join(offsets, [*LEVELS, "bucket"]).withColumn("start", F.col("offset") + F.coalesce(F.sum("n_tokens").over(inside), F.lit(0)))
    times = F.col("full") + F.when(F.col("start") < F.col("rest"), 1).otherwise(0)
    epochs = placed.where(times > 0).select("*", F.explode(F.sequence(F.lit(0).cast("long"), times - 1)).alias("epoch"))
    return epochs.select("doc_id", *[c for c in keep if c != "doc_id"], *LEVELS, "epoch", "n_tokens")


def op5(spark, sf_dir: str) -> DataFrame:
    return mix(spark.read.parquet(f"{sf_dir}/documents.parquet"))


def mixed_documents(docs: DataFrame, **how) -> DataFrame:
    """The chosen documents with the columns of ``documents``, one row per epoch in which a document is taken."""
    return mix(docs, keep=DOC_COLUMNS, **how).select(*DOC_COLUMNS)


def _case(column: str, weights: dict[str, int]) -> str:
    return "CASE " + " ".join(f"WHEN {column} = '{k}' THEN {v}" for k, v in weights.items()) + " ELSE 1 END" if weights else "1"


def _sql_level(name: str, source: str, parents: list[str], node: str, weights: dict[str, int], last: bool) -> str:
    keys = ", ".join([*parents, node])
    by = f"PARTITION BY {', '.join(parents)}" if parents else ""
    join = f"JOIN {source} b USING ({', '.join(parents)})" if parents else f"CROSS JOIN {source} b"
    return f"""{name}_0 AS (SELECT {keys}, SUM(tokens) * {MAX_EPOCHS} AS cap, SUM(tokens) AS tokens, {_case(node, weights)} AS weight FROM leaves GROUP BY {keys}),
{name}_1 AS (SELECT c.*, b.budget, CAST(cap AS DOUBLE) / weight AS ratio FROM {name}_0 c {join}),
{name}_2 AS (SELECT *, COALESCE(SUM(cap) OVER ({by} ORDER BY ratio, {node} ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS filled,
  SUM(weight) OVER ({by} ORDER BY ratio, {node} ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS open_weight FROM {name}_1),
{name}_3 AS (SELECT *, CAST(cap AS DOUBLE) * open_weight <= CAST(budget - filled AS DOUBLE) * weight AS is_full FROM {name}_2),
{name}_4 AS (SELECT *, COALESCE(SUM(cap) FILTER (is_full) OVER ({by}), 0) AS spent, COALESCE(SUM(weight) FILTER (NOT is_full) OVER ({by}), 0) AS sharing FROM {name}_3),
{name} AS (SELECT {keys}, {'tokens, ' if last else ''}CASE WHEN is_full THEN cap ELSE LEAST(CAST(FLOOR(CAST(budget - spent AS DOUBLE) * weight / CAST(sharing AS DOUBLE)) AS BIGINT), cap) END AS budget FROM {name}_4)"""


_WORDS_SQL = r"len(regexp_extract_all(text, '[^\x20\x09-\x0D]+'))"
OP5_SQL = f"""WITH docs AS (SELECT doc_id, CASE WHEN regexp_extract(COALESCE(source, ''), '([0-9]{{1,9}})$', 1) = '' THEN 'unknown'
  ELSE 'domain' || CAST(CAST(NULLIF(regexp_extract(source, '([0-9]{{1,9}})$', 1), '') AS BIGINT) % 4 AS VARCHAR) END AS domain,
  COALESCE(lang, 'unknown') AS lang_node, COALESCE(source, 'unknown') AS source_node, CAST(COALESCE({_WORDS_SQL}, 0) AS BIGINT) AS n_tokens FROM documents),
leaves AS (SELECT domain, lang_node, source_node, CAST(SUM(n_tokens) AS BIGINT) AS tokens FROM docs GROUP BY ALL),
root AS (SELECT CAST(FLOOR(SUM(tokens) * CAST({OF_ALL} AS DOUBLE)) AS BIGINT) AS budget FROM leaves),
{_sql_level("l1", "root", [], "domain", DOMAIN_WEIGHTS, False)},
{_sql_level("l2", "l1", ["domain"], "lang_node", LANG_WEIGHTS, False)},
{_sql_level("l3", "l2", ["domain", "lang_node"], "source_node", SOURCE_WEIGHTS, True)},
plan AS (SELECT domain, lang_node, source_node, CAST(CASE WHEN tokens > 0 THEN FLOOR(CAST(budget AS DOUBLE) / CAST(tokens AS DOUBLE)) ELSE 1 END AS BIGINT) AS whole, CAST(CASE WHEN tokens > 0 THEN budget % tokens ELSE 0 END AS BIGINT) AS rest FROM l3),
drawn AS (SELECT docs.*, whole, rest, md5('{SEED}|' || CAST(whole AS VARCHAR) || '|' || CAST(doc_id AS VARCHAR)) AS ord FROM docs JOIN plan USING (domain, lang_node, source_node)),
placed AS (SELECT *, COALESCE(SUM(n_tokens) OVER (PARTITION BY domain, lang_node, source_node ORDER BY ord, n_tokens ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS start FROM drawn)
SELECT doc_id, domain, lang_node, source_node, UNNEST(range(whole + CASE WHEN start < rest THEN 1 ELSE 0 END)) AS epoch, n_tokens FROM placed"""
