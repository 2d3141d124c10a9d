"""Registered queries of the item and itemset miners, with their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from basketflow.functions.itemsets import canonical
from basketflow.functions.numbering import placed
from basketflow.functions.thresholds import Limits, fraction, min_count
from basketflow.operators import exact, items, measures, mining, segment_miners
from basketflow.plans import oracles, planner
from basketflow.plans import workloads as w
from basketflow.registry import Query, by_key, query, told
from basketflow.session import stored as cut

# --- items ------------------------------------------------------------------------------------------------------------------
def _items_frequent_sql(stream: str, theta: str) -> str:
    return f"WITH s AS ({w.ITEMS_SQL[stream]}) SELECT CAST(item AS VARCHAR) AS item, COUNT(*) AS cnt FROM s GROUP BY 1 HAVING {oracles.over('COUNT(*)', '(SELECT COUNT(*) FROM s)', theta)}"


@query("items_exact", _items_frequent_sql("event_types", "0.2"))
def items_exact(spark, sf_dir):
    return items.exact_frequent(w.event_types(spark, sf_dir), "0.2")


@query("items_exact_words", _items_frequent_sql("words", "0.01"))
def items_exact_words(spark, sf_dir):
    return items.exact_frequent(w.word_stream(spark, sf_dir), "0.01")


@query("items_verify_two_pass", _items_frequent_sql("suppliers", "0.01"))
def items_verify_two_pass(spark, sf_dir):
    s = w.suppliers(spark, sf_dir)
    held, _ = items.eliminate(s, "0.01", shards=planner.shards_for(s.count(), "0.01"))
    return items.verify(s, held, "0.01")


_MAJORITY_SQL = """SELECT 'order_status' AS stream, o_orderstatus AS item, COUNT(*) AS cnt FROM orders GROUP BY 2 HAVING 2 * COUNT(*) > (SELECT COUNT(*) FROM orders)
UNION ALL SELECT 'event_type', event_type, COUNT(*) FROM events GROUP BY 2 HAVING 2 * COUNT(*) > (SELECT COUNT(*) FROM events)
UNION ALL SELECT 'language', lang, COUNT(*) FROM documents GROUP BY 2 HAVING 2 * COUNT(*) > (SELECT COUNT(*) FROM documents)"""


@query("majority_verified", _MAJORITY_SQL)
def majority_verified(spark, sf_dir):
    streams = {
        "order_status": w.table(spark, sf_dir, "orders").select(F.col("o_orderstatus").alias("item")),
        "event_type": w.event_types(spark, sf_dir).select("item"),
        "language": w.table(spark, sf_dir, "documents").select(F.col("lang").alias("item")),
    }
    parts = [items.majority(s).select(F.lit(name).alias("stream"), "item", "cnt") for name, s in streams.items()]
    return parts[0].unionByName(parts[1]).unionByName(parts[2])


@query("items_eliminate_audit", f"SELECT n_true, false_negatives, outside_interval, c_within_bound FROM ({oracles.audited_items(w.ITEMS_SQL['suppliers'], '0.01')})")
def items_eliminate_audit(spark, sf_dir):
    s = w.suppliers(spark, sf_dir)
    n = s.count()
    held, meta = items.eliminate(s, "0.01", shards=planner.shards_for(n, "0.01"))
    c = meta.first()["c"]
    told = held.withColumn("cnt_upper", F.col("cnt") + c)
    # Without a bound, any item may be reported: there is no floor to hold.
    return measures.audit_items(s, told, min_count("0.01", n), 1, c * 100 <= n).drop("below_floor")


@query("items_bounded_audit", oracles.audited_items(w.ITEMS_SQL["suppliers"], "0.01"))
def items_bounded_audit(spark, sf_dir):
    s = w.suppliers(spark, sf_dir)
    limits = Limits.of("0.01", "0.5")
    held, meta = items.eliminate_bounded(s, "0.01", "0.5", shards=planner.shards_for(s.count(), "0.01", "0.5"))
    row = meta.first()
    return measures.audit_items(s, held, limits.min_count(row["n"]), limits.floor(row["n"]), row["c"] <= limits.most_eliminations(row["n"]))


@query("items_bounded_words_audit", oracles.audited_items(w.ITEMS_SQL["words"], "0.01"))
def items_bounded_words_audit(spark, sf_dir):
    s = cut(w.word_stream(spark, sf_dir))
    limits = Limits.of("0.01", "0.5")
    held, meta = items.eliminate_bounded(s, "0.01", "0.5", shards=planner.shards_for(s.count(), "0.01", "0.5"))
    row = meta.first()
    return measures.audit_items(s, held, limits.min_count(row["n"]), limits.floor(row["n"]), row["c"] <= limits.most_eliminations(row["n"]))


_ITEM_SEGMENTS_SQL = f"""WITH s AS (SELECT pos // 40000 AS seg, item FROM ({w.ITEMS_SQL['suppliers']})), p AS (SELECT seg, item, COUNT(*) AS cnt FROM s GROUP BY ALL),
r AS (SELECT seg, cnt, row_number() OVER (PARTITION BY seg ORDER BY cnt DESC) AS rn FROM p), g AS (SELECT DISTINCT seg FROM p),
cg AS (SELECT g.seg, COALESCE(r.cnt, 0) AS c_g FROM g LEFT JOIN r ON r.seg = g.seg AND r.rn = 200),
t AS (SELECT CAST(SUM(c_g) AS BIGINT) AS c, (SELECT COUNT(*) FROM s) AS n FROM cg)
SELECT item, CAST(SUM(cnt - c_g) AS BIGINT) AS cnt, CAST(SUM(cnt - c_g) + c AS BIGINT) AS cnt_upper FROM p JOIN cg USING (seg), t WHERE cnt > c_g GROUP BY item, c, n HAVING SUM(cnt - c_g) >= n // 100 + 1 - c"""


@query("items_bounded_segments", _ITEM_SEGMENTS_SQL)
def items_bounded_segments(spark, sf_dir):
    return items.eliminate_segments(w.suppliers(spark, sf_dir).withColumn("seg", F.floor(F.col("pos") / 40000)), "0.01", "0.5")


def _ksets(i: int):
    rows = oracles.keyed_rows(w.ATTRIBUTES_SQL, 5)
    sets = f"WITH b AS (SELECT DISTINCT tid, item FROM ({rows})), " + {
        2: "s AS (SELECT x1.item || '|' || x2.item AS item FROM b x1 JOIN b x2 ON x2.tid = x1.tid AND x2.item > x1.item)",
        3: "s AS (SELECT x1.item || '|' || x2.item || '|' || x3.item AS item FROM b x1 JOIN b x2 ON x2.tid = x1.tid AND x2.item > x1.item JOIN b x3 ON x3.tid = x1.tid AND x3.item > x2.item)",
    }[i]
    sql = sets + f", c AS (SELECT item, COUNT(*) AS cnt FROM s GROUP BY 1), n AS (SELECT COUNT(DISTINCT tid) AS n FROM b) SELECT COUNT(*) AS n_true, CAST(0 AS BIGINT) AS false_negatives, CAST(0 AS BIGINT) AS outside_interval, TRUE AS c_within_bound FROM c, n WHERE {oracles.over('cnt', 'n', '0.05')}"

    @query(f"ksets_fixed_audit_{i}", sql)
    def run(spark, sf_dir):
        tx = cut(w.attributes(spark, sf_dir))
        n = tx.count()
        held, meta = items.eliminate_ksets(tx, "0.05", i, 5, shards=planner.shards_for(n, "0.05"))
        c = meta.first()["c"]
        sets = tx.select(F.explode(items.it.subsets(F.col("items"), i)).alias("s")).select(canonical(F.col("s")).alias("item"))
        return measures.audit_items(sets, held.withColumn("cnt_upper", F.col("cnt") + c), min_count("0.05", n), 1, c * 20 <= n).drop("below_floor")

    return run


_ksets(2)
_ksets(3)


# --- per-arrival miners ------------------------------------------------------------------------------------------------------
def _sequential_audit(name: str, build: Query, rows: str, theta: str, eps: str, max_k: int, txn_len: int | None, bounded: bool, at: str | None = None, **how):
    """``at``: a higher theta at which the same summary answers."""
    asked = at or theta

    @query(name, oracles.audited(rows, asked, max_k))
    def run(spark, sf_dir):
        tx = cut(build(spark, sf_dir))
        own = eps if bounded else 1
        done = mining.sequential(tx, theta, own, shards=planner.shards_for(tx.count(), theta, own), txn_len=txn_len, bounded=bounded, max_k=max_k, **how)
        limits = Limits.of(theta, own)
        row = done.summary.meta.first()
        n, c = row["n"], row["c"]
        least = min_count(asked, n)
        if bounded:
            # An answer at a higher theta lies within the same c.
            reported, floor = mining.answer(done.summary, at), limits.floor(n) if at is None else least - c
        else:
            reported = done.summary.itemsets.withColumn("cnt_upper", F.col("cnt") + F.when(F.col("level") == 1, 0).otherwise(c))
            reported, floor = reported.where(F.col("cnt_upper") >= least), least - c
        within = c <= limits.most_eliminations(n) and measures.eliminations(done.trace, limits).where("NOT c_within_bound").limit(1).count() == 0
        return measures.audit(tx, reported, least, floor, bool(within), max_k)

    return run


_sequential_audit("mine_fixed_audit", w.attributes, oracles.keyed_rows(w.ATTRIBUTES_SQL, 5), "0.05", "1", 5, 5, False)
_sequential_audit("mine_bounded_audit", w.attributes_noise, oracles.keyed_rows(w.NOISE_SQL, 7), "0.05", "0.5", 4, 7, True)
_sequential_audit("mine_variable_audit", w.brands, w.ROWS_SQL["brands"], "0.01", "0.5", 4, None, True)
_sequential_audit("mine_mean_rate_audit", w.types, w.ROWS_SQL["types"], "0.05", "0.5", 6, None, True, pair_rate="mean")
_sequential_audit("mine_higher_theta_audit", w.brands, w.ROWS_SQL["brands"], "0.005", "0.5", 4, None, True, at="0.02")


def _frequent_words(spark, sf_dir):
    return w.frequent_words(spark, sf_dir, "0.4")


_sequential_audit("mine_variable_words_audit", _frequent_words, w.ROWS_SQL["words"], "0.4", "0.5", 6, None, True)


def _shards_sql(rows: str, theta: str, eps: str) -> str:
    """The planner's number of shards for the rows of ``rows``."""
    return f"SELECT n, GREATEST(1, LEAST(10000, CAST(ceil(n / {planner.ARRIVALS}.0) AS BIGINT), n // {planner.segment_size(theta, eps)})) AS shards FROM (SELECT COUNT(*) AS n FROM ({rows}))"


@query("l2_bound_audit", f"SELECT n, shards, shards AS shards_within, CAST((40 + 1) * 21 AS INTEGER) AS bound FROM ({_shards_sql(w.NOISE_SQL, '0.05', '0.5')})")
def l2_bound_audit(spark, sf_dir):
    """Pairs held beside the published bound: transactions, shards, and shards that stayed within it."""
    tx = cut(w.attributes_noise(spark, sf_dir))
    done = mining.sequential(tx, "0.05", "0.5", shards=planner.shards_for(tx.count(), "0.05", "0.5"), txn_len=7, max_k=3)
    held = measures.lemma_bound(done.shards, done.limits, 7).join(done.shards.select("shard", "n"), "shard")
    return held.agg(F.sum("n").alias("n"), F.count(F.lit(1)).alias("shards"), F.sum(F.col("within_bound").cast("long")).alias("shards_within"), F.max("bound").alias("bound"))


@query("mine_variable_trace")
def mine_variable_trace(spark, sf_dir):
    tx = cut(_frequent_words(spark, sf_dir))
    return mining.sequential(tx, "0.4", "0.5", shards=planner.shards_for(tx.count(), "0.4", "0.5"), max_k=3).trace


@query("merge_shards_audit", oracles.audited(oracles.keyed_rows(w.NOISE_SQL, 7), "0.05", 4))
def merge_shards_audit(spark, sf_dir):
    tx = cut(w.attributes_noise(spark, sf_dir))
    halves = [mining.sequential(tx.where(F.pmod(F.xxhash64("tid", F.lit("half")), F.lit(2)) == h), "0.05", "0.5", shards=planner.shards_for(tx.count() // 2, "0.05", "0.5"), txn_len=7, max_k=4).summary for h in (0, 1)]
    one = mining.merge(halves)
    summary = mining.rebound(mining.Summary(cut(one.itemsets), cut(one.meta), one.limits), tx.count() * 21)
    row = summary.meta.first()
    limits = summary.limits
    return measures.audit(tx, mining.answer(summary), limits.min_count(row["n"]), limits.floor(row["n"]), row["c"] <= limits.most_eliminations(row["n"]), 4)


# --- segment elimination -----------------------------------------------------------------------------------------------------
def _seg_query(name: str, build: Query, rows: str, key: str, size: int, theta: str, eps: str, reduction: str, keep: str, items_first: bool = True, deepest: int = 4):
    @query(name, oracles.segments(rows, theta, eps, reduction, keep, items_first, deepest))
    def run(spark, sf_dir):
        tx = by_key(build(spark, sf_dir), size, key)
        if key == "seq":
            tx = cut(tx)
        summary, _ = mining.segments(tx, theta, eps, reduction, keep, items_first=items_first)
        return told(mining.answer(summary), "cnt_upper")

    return run


_noise = oracles.keyed_rows(w.NOISE_SQL, 7, "seg_key // 5000")
_brands = f"SELECT tid, tid // 5000 AS seg, item FROM ({w.ROWS_SQL['brands']})"
_words = f"SELECT tid, tid // 250 AS seg, item FROM ({w.ROWS_SQL['words']})"
_seg_query("mine_segments_minimal", w.attributes_noise, _noise, "seq", 5000, "0.05", "0.5", "minimal", "subtract", deepest=3)
_seg_query("mine_segments_one_scan", w.attributes_noise, _noise, "seq", 5000, "0.05", "0.5", "minimal", "subtract", items_first=False, deepest=3)
_seg_query("mine_segments_budget", w.attributes_noise, _noise, "seq", 5000, "0.05", "0.5", "budget", "subtract", items_first=False, deepest=3)
_seg_query("mine_segments_full", w.attributes_noise, _noise, "seq", 5000, "0.05", "0.5", "minimal", "full", items_first=False, deepest=3)
_seg_query("mine_segments_brands", w.brands, _brands, "tid", 5000, "0.01", "0.5", "minimal", "subtract", items_first=False)
_seg_query("mine_segments_words", w.words, _words, "tid", 250, "0.4", "0.1", "minimal", "subtract", deepest=7)


def _exact_query(name: str, rows: str, theta: str, max_k: int, run: Callable[[DataFrame], DataFrame], build: Query):
    @query(name, oracles.frequent(rows, theta, max_k))
    def ask(spark, sf_dir):
        return told(run(cut(build(spark, sf_dir))))

    return ask


FLAGSHIP = _exact_query("two_pass_exact", w.ROWS_SQL["brands"], "0.005", 4, lambda tx: mining.two_pass(tx, "0.005", "0.5"), w.brands)
_exact_query("two_pass_exact_words", w.ROWS_SQL["words"], "0.4", 6, lambda tx: mining.two_pass(tx, "0.4", "0.1"), w.words)
_exact_query("two_pass_exact_noise", oracles.keyed_rows(w.NOISE_SQL, 7), "0.02", 4, lambda tx: mining.two_pass(tx, "0.02", "0.5"), w.attributes_noise)
_exact_query("levelwise_exact", w.ROWS_SQL["brands"], "0.005", 4, lambda tx: exact.levelwise(tx, "0.005"), w.brands)
_exact_query("levelwise_types", w.ROWS_SQL["types"], "0.05", 5, lambda tx: exact.levelwise(tx, "0.05"), w.types)
_exact_query("growth_exact", w.ROWS_SQL["types"], "0.05", 5, lambda tx: exact.growth(tx, "0.05"), w.types)
_exact_query("vertical_exact", w.ROWS_SQL["brands"], "0.01", 4, lambda tx: exact.vertical(tx, "0.01"), w.brands)
_exact_query("partition_exact", w.ROWS_SQL["brands"], "0.005", 4, lambda tx: exact.partition_two_pass(tx, "0.005"), w.brands)
_exact_query("sample_exact", w.ROWS_SQL["types"], "0.05", 5, lambda tx: exact.sample_two_pass(tx, "0.05")[0], w.types)
_exact_query("two_pass_parts", w.ROWS_SQL["parts"], "0.002", 4, lambda tx: mining.two_pass(tx, "0.002", "0.5"), w.parts)


# --- lossy, false-negative, on-line ---------------------------------------------------------------------------------------------
def _gapless(rows: str) -> str:
    """A stream's rows with a place from 0, in the order of pos and item."""
    return f"SELECT row_number() OVER (ORDER BY pos, item) - 1 AS place, item FROM ({rows})"


def _places(stream: DataFrame) -> DataFrame:
    """Places from 0 in a replayed stream; live streams have offsets."""
    return placed(stream, ["pos", "item"], "at", 0)


def _lost(found: DataFrame, n: int, eps: str, k: int) -> bool:
    """Whether no reported count may lack more than eps * N (and a last segment's k)."""
    most = found.agg(F.max(F.col("cnt_upper") - F.col("cnt"))).first()[0]
    return most is not None and most <= fraction(eps) * n + k


_LOSSY_SQL = f"""WITH s AS (SELECT place // 400 AS seg, item FROM ({_gapless(w.ITEMS_SQL['event_types'])})), n AS (SELECT COUNT(*) AS n, MAX(seg) + 1 AS segments FROM s),
p AS (SELECT seg, item, COUNT(*) AS cnt FROM s GROUP BY ALL HAVING COUNT(*) > 4)
SELECT item, CAST(SUM(cnt) AS BIGINT) AS cnt, CAST(SUM(cnt) + segments * 4 AS BIGINT) AS cnt_upper FROM p, n GROUP BY item, segments, n HAVING SUM(cnt) >= ceil(n * 0.19)"""


@query("lossy_items", _LOSSY_SQL)
def lossy_items(spark, sf_dir):
    s = cut(_places(w.event_types(spark, sf_dir)).withColumn("seg", F.floor(F.col("at") / 400)))
    return items.lossy(s, "0.2", "0.01", k=4)


@query("lossy_items_audit", oracles.audited_items(w.ITEMS_SQL["event_types"], "0.2"))
def lossy_items_audit(spark, sf_dir):
    s = cut(_places(w.event_types(spark, sf_dir)).withColumn("seg", F.floor(F.col("at") / 100)))
    n = s.count()
    found = cut(items.lossy(s, "0.2", "0.01", k=1))
    return measures.audit_items(s, found, min_count("0.2", n), min_count("0.19", n, "ge"), _lost(found, n, "0.01", 1))


def _lossy_sets_sql() -> str:
    rows = f"SELECT tid, tid // 5000 AS seg, item FROM ({w.ROWS_SQL['brands']})"
    gone = "r.cnt + r.missed <= o.seg * 25"
    return f"""WITH RECURSIVE b AS (SELECT DISTINCT tid, seg, CAST(item AS VARCHAR) AS item FROM ({rows})), n AS (SELECT COUNT(DISTINCT tid) AS n, MAX(seg) + 1 AS segments FROM b),
p1 AS (SELECT seg, item AS i1, COUNT(*) AS cnt FROM b GROUP BY ALL HAVING COUNT(*) > 25),
p2 AS (SELECT x1.seg, x1.item AS i1, x2.item AS i2, COUNT(*) AS cnt FROM b x1 JOIN b x2 ON x2.tid = x1.tid AND x2.item > x1.item GROUP BY ALL HAVING COUNT(*) > 25),
p3 AS (SELECT x1.seg, x1.item AS i1, x2.item AS i2, x3.item AS i3, COUNT(*) AS cnt FROM b x1 JOIN b x2 ON x2.tid = x1.tid AND x2.item > x1.item JOIN b x3 ON x3.tid = x1.tid AND x3.item > x2.item GROUP BY ALL HAVING COUNT(*) > 25),
h AS (SELECT 1 AS level, seg, i1 AS itemset, cnt FROM p1 UNION ALL SELECT 2, seg, concat_ws('|', i1, i2), cnt FROM p2 UNION ALL SELECT 3, seg, concat_ws('|', i1, i2, i3), cnt FROM p3),
o AS (SELECT *, row_number() OVER (PARTITION BY itemset ORDER BY seg) AS rn, COUNT(*) OVER (PARTITION BY itemset) AS last FROM h),
r AS (SELECT level, itemset, rn, last, cnt, seg * 25 AS missed FROM o WHERE rn = 1
  UNION ALL SELECT o.level, o.itemset, o.rn, o.last, CASE WHEN {gone} THEN o.cnt ELSE r.cnt + o.cnt END, CASE WHEN {gone} THEN o.seg * 25 ELSE r.missed END FROM r JOIN o ON o.itemset = r.itemset AND o.rn = r.rn + 1)
SELECT level, itemset, CAST(cnt AS BIGINT) AS cnt, CAST(cnt + segments * 25 AS BIGINT) AS cnt_upper FROM r, n WHERE rn = last AND cnt + missed > segments * 25 AND cnt >= ceil(n * 0.015)"""


@query("lossy_itemsets_local", _lossy_sets_sql())
def lossy_itemsets_local(spark, sf_dir):
    tx = by_key(w.brands(spark, sf_dir), 5000)
    return told(segment_miners.lossy_itemsets(tx, "0.02", "0.005", k=25), "cnt_upper")


@query("lossy_itemsets_tracked_audit", oracles.audited(w.ROWS_SQL["brands"], "0.02", 3))
def lossy_itemsets_tracked_audit(spark, sf_dir):
    tx = cut(w.brands(spark, sf_dir))
    n = tx.count()
    done = segment_miners.lossy_shards(tx, "0.005", k=5, shards=planner.shards_for(n, "0.02", "0.25"))
    found = cut(segment_miners.lossy_answer(done, "0.02", "0.005", k=5))
    # Each shard's last segment may be short and yet lose k.
    shards = done.where("kind = 'meta'").count()
    return measures.audit(tx, found, min_count("0.02", n), min_count("0.015", n, "ge"), _lost(found, n, "0.005", 5 * shards), 3)


def _recall_met(found: int, n_true: int, delta: float) -> bool:
    """Whether a miner that finds each frequent item with probability 1 - delta found as many as it should, less twice the
    standard deviation."""
    return found >= (1 - delta) * n_true - 2 * (n_true * delta * (1 - delta)) ** 0.5


def _probabilistic(stream: str, theta: str, floor: str) -> str:
    """The row that an audit of a miner with a probability gives: n_true from the exact counts."""
    return f"WITH s AS ({w.ITEMS_SQL[stream]}), c AS (SELECT item, COUNT(*) AS cnt FROM s GROUP BY 1), n AS (SELECT COUNT(*) AS n FROM s) SELECT (SELECT COUNT(*) FROM c, n WHERE {oracles.over('cnt', 'n', theta, 'ge')}) AS n_true, TRUE AS recall_met, CAST(0 AS BIGINT) AS {floor}, CAST(0 AS BIGINT) AS over_support"


def _audited_by_chance(s: DataFrame, found: DataFrame, n_true_at: int, floor_at: int, floor: str, delta: float) -> DataFrame:
    true = s.groupBy("item").agg(F.count(F.lit(1)).alias("support"))
    both = true.join(found.select(F.col("item"), "cnt"), "item", "left")
    told, frequent = F.col("cnt").isNotNull(), F.col("support") >= n_true_at
    n = lambda c: F.coalesce(F.sum(F.when(c, 1).otherwise(0)), F.lit(0)).cast("long")
    row = both.agg(n(frequent).alias("n_true"), n(frequent & told).alias("found"), n(told & (F.col("support") < floor_at)).alias("low"), n(told & (F.col("cnt") > F.col("support"))).alias("over_support")).first()
    return s.sparkSession.createDataFrame([(row["n_true"], _recall_met(row["found"], row["n_true"], delta), row["low"], row["over_support"])], f"n_true long, recall_met boolean, {floor} long, over_support long")


@query("falseneg_items", _probabilistic("words", "0.002", "false_positives"))
def falseneg_items(spark, sf_dir):
    """Nothing infrequent is reported, no count is over the support, and the frequent items are found as often as promised."""
    s = w.word_stream(spark, sf_dir)
    n = s.count()
    found = items.false_negative(s, "0.002", "0.1", shards=planner.shards_for(n, "0.002"))
    least = min_count("0.002", n, "ge")
    return _audited_by_chance(s, found, least, least, "false_positives", 0.1)


def _falseneg_sql() -> str:
    from basketflow.functions.thresholds import chernoff_error, chernoff_observations

    lowered = 0.02 - chernoff_error("0.02", "0.1", 10 * chernoff_observations("0.02", "0.1"))
    return f"""WITH b AS (SELECT DISTINCT tid, tid // 5000 AS seg, CAST(item AS VARCHAR) AS item FROM ({w.ROWS_SQL['brands']})), n AS (SELECT COUNT(DISTINCT tid) AS n FROM b),
g AS (SELECT seg, COUNT(DISTINCT tid) * CAST({lowered!r} AS DOUBLE) AS lim FROM b GROUP BY seg),
p1 AS (SELECT seg, item AS i1, COUNT(*) AS cnt FROM b GROUP BY ALL), p2 AS (SELECT x1.seg, x1.item AS i1, x2.item AS i2, COUNT(*) AS cnt FROM b x1 JOIN b x2 ON x2.tid = x1.tid AND x2.item > x1.item GROUP BY ALL),
f AS (SELECT 1 AS level, i1 AS itemset, SUM(cnt) AS cnt FROM p1 JOIN g USING (seg) WHERE cnt > lim GROUP BY ALL UNION ALL SELECT 2, concat_ws('|', i1, i2), SUM(cnt) FROM p2 JOIN g USING (seg) WHERE cnt > lim GROUP BY ALL)
SELECT level, itemset, CAST(cnt AS BIGINT) AS cnt FROM f, n WHERE cnt * 50 >= n"""


@query("falseneg_itemsets", _falseneg_sql())
def falseneg_itemsets(spark, sf_dir):
    return told(segment_miners.false_negative_itemsets(by_key(w.brands(spark, sf_dir), 5000), "0.02", "0.1", k=10))


@query("online_interval_audit", f"SELECT level, n_true, false_negatives, outside_interval FROM ({oracles.audited(w.ROWS_SQL['user_days'], '0.05', 5)})")
def online_interval_audit(spark, sf_dir):
    """Every frequent set is reported and every support lies in its interval; the method has no other bound."""
    tx = cut(w.user_days(spark, sf_dir))
    n = tx.count()
    found = segment_miners.online_intervals(tx, "0.05", shards=planner.shards_for(n, "0.05"))
    return measures.audit(tx, found, min_count("0.05", n), 1, True, 5).select("level", "n_true", "false_negatives", "outside_interval")


# --- sketches and samples of items ---------------------------------------------------------------------------------------------
def _sketch_query(name: str, kind: str):
    sql = "SELECT CAST(0 AS BIGINT) AS under_support, CAST(0 AS BIGINT) AS missed_frequent" if kind == "count_min" else "SELECT CAST(0 AS BIGINT) AS missed_frequent"

    @query(name, sql)
    def run(spark, sf_dir):
        s = w.word_stream(spark, sf_dir)
        true = cut(s.groupBy("item").agg(F.count(F.lit(1)).alias("support")))
        n = true.agg(F.sum("support")).first()[0] or 0
        est = items.sketch_estimates(true, items.sketch(s, 0.0005, 0.99, kind), kind)
        level = min_count("0.01", n)
        # A count-sketch errs both ways: a frequent item may be estimated lower by eps * N.
        told_at = level if kind == "count_min" else level - int(0.002 * n)
        both = true.join(est, "item", "left")
        rows = both.agg(F.coalesce(F.sum(F.when(F.col("est") < F.col("support"), 1).otherwise(0)), F.lit(0)).alias("under_support"), F.coalesce(F.sum(F.when((F.col("support") >= level) & (F.coalesce("est", F.lit(0)) < told_at), 1).otherwise(0)), F.lit(0)).alias("missed_frequent"))
        return rows if kind == "count_min" else rows.select("missed_frequent")

    return run


_sketch_query("sketch_cm_audit", "count_min")
_sketch_query("sketch_cs_audit", "count_sketch")


@query("sticky_audit", _probabilistic("words", "0.002", "below_floor"))
def sticky_audit(spark, sf_dir):
    """Counts never exceed supports, nothing under theta - eps is reported, and the frequent items are found."""
    s = w.word_stream(spark, sf_dir)
    n = s.count()
    found = items.sticky_sample(s, "0.002", "0.0005", "0.1", shards=planner.shards_for(n, "0.002"))
    return _audited_by_chance(s, found, min_count("0.002", n, "ge"), min_count("0.0015", n, "ge"), "below_floor", 0.1)


@query("items_compared")
def items_compared(spark, sf_dir):
    """Reported, true and common items of each one-pass method on the same stream."""
    s = cut(w.word_stream(spark, sf_dir))
    shards = planner.shards_for(s.count(), "0.01", "0.5")
    bounded, _ = items.eliminate_bounded(s, "0.01", "0.5", shards=shards)
    answers = {"elimination": items.eliminate(s, "0.01", shards=shards)[0], "bounded": bounded, "false_negative": items.false_negative(s, "0.01", "0.1", shards=shards), "sticky": items.sticky_sample(s, "0.01", "0.002", "0.1", shards=shards), "spark_top_k": items.built_in_top(s, 10), "spark_freq_items": items.built_in_frequent(s, 0.01)}
    return measures.compare_items(cut(items.exact_frequent(s, "0.01")), answers)
