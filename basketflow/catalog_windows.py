"""Registered queries of window models, condensed answers, other patterns and neighbouring problems, with their SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from basketflow.functions.itemsets import canonical
from basketflow.functions.numbering import placed
from basketflow.functions.thresholds import Limits, pairs
from basketflow.operators import closed_monitor, condensed, exact, measures, mining, neighbours, patterns, windows
from basketflow.plans import oracles, planner
from basketflow.plans import workloads as w
from basketflow.registry import query, told
from basketflow.session import stored as cut

# The stream workload: (user, day) baskets in the order of their first event. A replayed stream is numbered by ranges; a live
# one carries offsets.
_STREAM_SQL = f"""ev AS (SELECT DISTINCT {'user_id * 100000 + datediff(' + chr(39) + 'day' + chr(39) + ', DATE ' + chr(39) + '2020-01-01' + chr(39) + ', CAST(ts AS DATE))'} AS tid, event_type AS item FROM events),
fi AS (SELECT user_id * 100000 + datediff('day', DATE '2020-01-01', CAST(ts AS DATE)) AS tid, arg_min(event_id, (ts, event_id)) AS seq, MIN(CAST(ts AS DATE)) AS day FROM events GROUP BY 1),
pl AS (SELECT tid, day, row_number() OVER (ORDER BY seq, tid) AS place FROM fi),
b AS (SELECT tid, item, place, day FROM ev JOIN pl USING (tid)),
s1 AS (SELECT tid, place, day, 1 AS level, item AS itemset FROM b),
s2 AS (SELECT a.tid, a.place, a.day, 2 AS level, a.item || '|' || c.item AS itemset FROM b a JOIN b c ON a.tid = c.tid AND a.item < c.item),
s3 AS (SELECT a.tid, a.place, a.day, 3 AS level, a.item || '|' || c.item || '|' || d.item AS itemset FROM b a JOIN b c ON a.tid = c.tid AND a.item < c.item JOIN b d ON a.tid = d.tid AND c.item < d.item),
s4 AS (SELECT a.tid, a.place, a.day, 4 AS level, a.item || '|' || c.item || '|' || d.item || '|' || e.item AS itemset FROM b a JOIN b c ON a.tid = c.tid AND a.item < c.item JOIN b d ON a.tid = d.tid AND c.item < d.item JOIN b e ON a.tid = e.tid AND d.item < e.item),
s5 AS (SELECT tid, place, day, 5 AS level, string_agg(item, '|' ORDER BY item) AS itemset FROM b GROUP BY ALL HAVING COUNT(*) = 5),
s AS (SELECT * FROM s1 UNION ALL SELECT * FROM s2 UNION ALL SELECT * FROM s3), every_set AS (SELECT * FROM s UNION ALL SELECT * FROM s4 UNION ALL SELECT * FROM s5)"""


#: The most event types of a (user, day): sets of every size are counted.
LONGEST = 5


def stream(spark, sf_dir: str) -> DataFrame:
    return placed(w.user_days(spark, sf_dir), ["seq", "tid"])


@query("landmark_from", f"WITH {_STREAM_SQL}, n AS (SELECT COUNT(*) AS n FROM pl WHERE place >= 1001) SELECT level, itemset, COUNT(*) AS cnt FROM every_set WHERE place >= 1001 GROUP BY ALL HAVING COUNT(*) * 20 > (SELECT n FROM n)")
def landmark_from(spark, sf_dir):
    return told(windows.landmark(cut(stream(spark, sf_dir)), 1001, lambda tx: exact.levelwise(cut(tx), "0.05"), key="place"))


def _sliding_sql(width: int, slide: int) -> str:
    return f"""e AS (SELECT UNNEST(range({slide}, (SELECT ((MAX(place) - 1) // {slide} + 1) * {slide} FROM pl) + 1, {slide})) AS win_end),
wn AS (SELECT win_end, COUNT(*) AS n FROM pl JOIN e ON place > win_end - {width} AND place <= win_end GROUP BY 1),
wc AS (SELECT win_end, level, itemset, COUNT(*) AS cnt FROM every_set JOIN e ON place > win_end - {width} AND place <= win_end GROUP BY ALL)"""


@query("sliding_count", f"WITH {_STREAM_SQL}, {_sliding_sql(1000, 250)} SELECT win_end, level, itemset, cnt FROM wc JOIN wn USING (win_end) WHERE cnt * 10 > n")
def sliding_count(spark, sf_dir):
    return told(windows.sliding(cut(stream(spark, sf_dir)), 1000, 250, "0.1", LONGEST), "win_end")


@query("sliding_recomputed", f"WITH {_STREAM_SQL}, {_sliding_sql(1000, 500)} SELECT win_end, level, itemset, cnt FROM wc JOIN wn USING (win_end) WHERE cnt * 10 > n")
def sliding_recomputed(spark, sf_dir):
    """Every window mined again from its transactions."""
    return told(windows.recomputed(cut(stream(spark, sf_dir)), 1000, 500, "0.1"), "win_end")


@query("sliding_time", f"""WITH {_STREAM_SQL}, e AS (SELECT DISTINCT CAST(day AS DATE) - CAST(k AS INTEGER) AS win_start FROM pl, range(7) r(k)),
wn AS (SELECT win_start, COUNT(*) AS n FROM pl JOIN e ON day >= win_start AND day < win_start + 7 GROUP BY 1),
wc AS (SELECT win_start, level, itemset, COUNT(*) AS cnt FROM every_set JOIN e ON day >= win_start AND day < win_start + 7 GROUP BY ALL)
SELECT strftime(win_start, '%Y-%m-%d') AS win_start, level, itemset, cnt FROM wc JOIN wn USING (win_start) WHERE cnt * 10 > n""")
def sliding_time(spark, sf_dir):
    day = F.date_add(F.lit("2020-01-01").cast("date"), F.pmod("tid", F.lit(100000)).cast("int")).cast("timestamp")
    tx = w.user_days(spark, sf_dir).withColumn("ts", day)
    found = windows.sliding_time(tx, "7 days", "1 day", "0.1", LONGEST)
    return told(found.withColumn("win_start", F.date_format("win_start", "yyyy-MM-dd")), "win_start")


def _closed_sql(width: int, slide: int) -> str:
    return f"""WITH {_STREAM_SQL}, {_sliding_sql(width, slide)}, fr AS (SELECT win_end, level, itemset, cnt FROM wc JOIN wn USING (win_end) WHERE cnt * 20 > n)
SELECT win_end, level, itemset, cnt FROM fr WHERE NOT EXISTS (SELECT 1 FROM fr q WHERE q.win_end = fr.win_end AND q.level = fr.level + 1 AND q.cnt = fr.cnt AND list_has_all(string_split(q.itemset, '|'), string_split(fr.itemset, '|')))"""


@query("sliding_closed", _closed_sql(1000, 500))
def sliding_closed(spark, sf_dir):
    """Closed sets of every window of the stream, by the monitor."""
    return told(closed_monitor.monitor(cut(stream(spark, sf_dir)), 1000, 500, "0.05")[0], "win_end")


@query("boundary_nodes")
def boundary_nodes(spark, sf_dir):
    """What the monitor holds at the end of each slide: nodes of each class, beside all sets of the window."""
    return closed_monitor.monitor(cut(stream(spark, sf_dir)), 1000, 500, "0.05")[1]


@query("boundary_churn")
def boundary_churn(spark, sf_dir):
    """Nodes of the monitor that change their class from one slide to the next."""
    return closed_monitor.monitor(cut(stream(spark, sf_dir)), 1000, 500, "0.05")[2]


@query("sliding_elim_audit", f"""WITH {_STREAM_SQL}, {_sliding_sql(1000, 250)} SELECT win_end, COUNT(*) FILTER (cnt * 10 > n) AS n_true, CAST(0 AS BIGINT) AS false_negatives, CAST(0 AS BIGINT) AS below_floor, TRUE AS c_within_bound FROM wc JOIN wn USING (win_end) GROUP BY win_end""")
def sliding_elim_audit(spark, sf_dir):
    tx = cut(stream(spark, sf_dir))
    found, meta = windows.sliding_elimination(tx, 1000, 250, "0.1", "0.5", LONGEST)
    truth = cut(windows.sliding(tx, 1000, 250, "0.00001", LONGEST))
    both = truth.join(meta, "win_end").join(found.select("win_end", "itemset", F.lit(True).alias("told")), ["win_end", "itemset"], "left")
    frequent, reported = F.col("cnt") * 10 > F.col("n"), F.coalesce("told", F.lit(False))
    tally = lambda c: F.sum(F.when(c, 1).otherwise(0))
    return both.groupBy("win_end").agg(tally(frequent).alias("n_true"), tally(frequent & ~reported).alias("false_negatives"), tally(reported & (F.col("cnt") * 20 <= F.col("n"))).alias("below_floor"), F.bool_and(F.col("c") * 20 <= F.col("n")).alias("c_within_bound"))


_DAMPED_SQL = f"""WITH {_STREAM_SQL}, m AS (SELECT MAX(place) AS now FROM pl), t AS (SELECT SUM(pow(CAST(0.999 AS DOUBLE), now - place)) AS total FROM pl, m),
wt AS (SELECT level, itemset, SUM(pow(CAST(0.999 AS DOUBLE), now - place)) AS weight FROM every_set, m GROUP BY ALL)"""


@query("damped_exact", f"{_DAMPED_SQL} SELECT level, itemset, CAST(round(weight, 6) AS DOUBLE) AS weight FROM wt, t WHERE weight > total * CAST(0.05 AS DOUBLE)")
def damped_exact(spark, sf_dir):
    """Damped weights at the end of the stream."""
    tx = cut(stream(spark, sf_dir))
    found = windows.damped_exact(tx, 0.999, "0.05", LONGEST, tx.agg(F.max("place")).first()[0] or 1)
    return found.select("level", canonical(F.col("itemset")).alias("itemset"), F.round("weight", 6).alias("weight"))


@query("damped_lattice_audit", f"{_DAMPED_SQL} SELECT COUNT(*) AS n_true, CAST(0 AS BIGINT) AS missed_heavy, CAST(0 AS BIGINT) AS under_weight FROM wt, t WHERE weight > total * CAST(0.05 AS DOUBLE)")
def damped_lattice_audit(spark, sf_dir):
    """No set over theta is missed, and no estimate is under the exact weight."""
    tx = cut(stream(spark, sf_dir))
    now = tx.agg(F.max("place")).first()[0] or 1
    est = windows.damped_lattice(tx, 0.999, "0.05", 0.01, LONGEST, 200, planner.shards_for(now, "0.05"))
    true = windows.damped_exact(tx, 0.999, "0.05", LONGEST, now)
    both = true.select("itemset", F.col("weight").alias("exact")).join(est.select("itemset", "weight"), "itemset", "left")
    n = lambda c: F.coalesce(F.sum(F.when(c, 1).otherwise(0)), F.lit(0)).cast("long")
    return both.agg(F.count(F.lit(1)).alias("n_true"), n(F.col("weight").isNull()).alias("missed_heavy"), n(F.col("weight") < F.col("exact") - 1e-6).alias("under_weight"))


_CELL_SQL = f"""WITH {_STREAM_SQL}, d AS (SELECT e.*, epoch(CAST(day AS TIMESTAMP)) AS sec FROM every_set e),
e AS (SELECT epoch(TIMESTAMP '2024-01-31') AS now), e1 AS (SELECT floor((now - 7 * 86400) / 1209600) * 1209600 AS b1 FROM e), e2 AS (SELECT b1, floor((b1 - 14 * 86400) / 1209600) * 1209600 AS b2 FROM e1),
g AS (SELECT d.*, CASE WHEN sec >= b1 THEN 86400 WHEN sec >= b2 THEN 604800 ELSE 1209600 END AS grain FROM d, e2),
cells AS (SELECT CAST(grain AS BIGINT) AS grain, CAST(floor(sec / grain) * grain AS BIGINT) AS cell_start, level, itemset, COUNT(*) AS cnt FROM g GROUP BY ALL)"""


def _cells(spark, sf_dir, weight=None):
    day = F.date_add(F.lit("2020-01-01").cast("date"), F.pmod("tid", F.lit(100000)).cast("int")).cast("timestamp")
    return windows.tilted_cells(w.user_days(spark, sf_dir).withColumn("ts", day), LONGEST, F.lit("2024-01-31 00:00:00").cast("timestamp"), weight=weight)


@query("tilted_cells", f"{_CELL_SQL} SELECT grain, cell_start, itemset, cnt FROM cells")
def tilted_cells(spark, sf_dir):
    return _cells(spark, sf_dir).select("grain", "cell_start", canonical(F.col("itemset")).alias("itemset"), "cnt")


def _interval_sql(start: int, end: int) -> str:
    return f"{_CELL_SQL} SELECT itemset, CAST(SUM(CASE WHEN cell_start >= {start} AND cell_start + grain <= {end} THEN cnt ELSE 0 END) AS BIGINT) AS cnt, CAST(SUM(cnt) AS BIGINT) AS cnt_upper FROM cells WHERE cell_start < {end} AND cell_start + grain > {start} GROUP BY itemset"


@query("tilted_interval", _interval_sql(1704240000, 1706140800))
def tilted_interval(spark, sf_dir):
    """An interval whose ends lie inside cells: 3 to 24 January."""
    found = windows.tilted_query(_cells(spark, sf_dir), 1704240000, 1706140800)
    return found.select(canonical(F.col("itemset")).alias("itemset"), "cnt", "cnt_upper")


@query("tilted_weighted", f"{_CELL_SQL.replace('COUNT(*) AS cnt FROM g', 'COUNT(*) AS cnt, SUM(pow(CAST(0.9 AS DOUBLE), ((SELECT now FROM e) - sec) / 86400)) AS weight FROM g')} SELECT grain, cell_start, itemset, cnt, round(weight, 6) AS weight FROM cells")
def tilted_weighted(spark, sf_dir):
    """Cells whose transactions are weighed by their age: 0.9 for each day."""
    age = (F.unix_timestamp(F.lit("2024-01-31 00:00:00").cast("timestamp")) - F.unix_timestamp("ts")) / 86400
    found = _cells(spark, sf_dir, F.pow(F.lit(0.9), age))
    return found.select("grain", "cell_start", canonical(F.col("itemset")).alias("itemset"), "cnt", F.round("weight", 6).alias("weight"))


# --- condensed answers ---------------------------------------------------------------------------------------------------------
def _superset(equal: str) -> str:
    return f"(SELECT 1 FROM fr q WHERE q.level = fr.level + 1 {equal} AND list_has_all(string_split(q.itemset, '|'), string_split(fr.itemset, '|')))"


_FREQUENT_SQL = f"WITH {oracles.levels(w.ROWS_SQL['types'], '0.02', 6)}, fr AS ({oracles.union(6)})"


@query("closed_sets", f"{_FREQUENT_SQL} SELECT level, itemset, cnt FROM fr WHERE NOT EXISTS {_superset('AND q.cnt = fr.cnt')}")
def closed_sets(spark, sf_dir):
    return told(condensed.closed(cut(exact.growth(w.types(spark, sf_dir), "0.02"))))


@query("maximal_sets", f"{_FREQUENT_SQL} SELECT level, itemset, cnt FROM fr WHERE NOT EXISTS {_superset('')}")
def maximal_sets(spark, sf_dir):
    return told(condensed.maximal(cut(exact.growth(w.types(spark, sf_dir), "0.02"))))


@query("closed_dense", f"WITH {oracles.levels(w.ROWS_SQL['dense'], '0.3', 4)}, fr AS ({oracles.union(4)}) SELECT level, itemset, cnt FROM fr WHERE NOT EXISTS {_superset('AND q.cnt = fr.cnt')}")
def closed_dense(spark, sf_dir):
    """Closed sets of the dense 64-item baskets."""
    return told(condensed.closed(cut(exact.levelwise(cut(w.dense(spark, sf_dir)), "0.3"))))


@query("delta_cover", f"WITH {oracles.levels(w.ROWS_SQL['types'], '0.05', 5)}, fr AS ({oracles.union(5)}) SELECT COUNT(*) AS n, COUNT(*) AS n_covered, TRUE AS fewer FROM fr")
def delta_cover(spark, sf_dir):
    """Frequent sets, those that a chosen set covers, and whether the cover is smaller than the answer."""
    freq = cut(exact.growth(w.types(spark, sf_dir), "0.05"))
    chosen = cut(condensed.delta_cover(freq, 0.8))
    covered = condensed.covers(freq, 0.8).join(chosen.select(F.col("itemset").alias("q")), "q", "left_semi").select("p").distinct()
    n, m, k = freq.count(), covered.count(), chosen.count()
    return spark.createDataFrame([(n, m, 0 < k < n)], "n long, n_covered long, fewer boolean")


_RULES_SQL = f"""WITH {oracles.levels(w.ROWS_SQL['types'], '0.05', 2)}
SELECT x.a AS antecedent, x.c AS consequent, x.cnt, round(x.cnt / n.n, 6) AS support, round(x.cnt / l.cnt, 6) AS confidence, round(CAST(x.cnt AS DOUBLE) / l.cnt * n.n / r.cnt, 6) AS lift
FROM (SELECT i1 AS a, i2 AS c, cnt FROM l2 UNION ALL SELECT i2, i1, cnt FROM l2) x JOIN l1 l ON l.i1 = x.a JOIN l1 r ON r.i1 = x.c, n WHERE CAST(x.cnt AS DOUBLE) / l.cnt >= 0.4"""


@query("rules", _RULES_SQL)
def rules(spark, sf_dir):
    tx = cut(w.types(spark, sf_dir))
    found = condensed.rules(cut(exact.levelwise(tx, "0.05", 2)), tx.count(), 0.4)
    return found.select(canonical(F.col("antecedent")).alias("antecedent"), "consequent", "cnt", F.round("support", 6).alias("support"), F.round("confidence", 6).alias("confidence"), F.round("lift", 6).alias("lift"))


_CHANGE_SQL = f"""WITH {_STREAM_SQL}, sz AS (SELECT CAST(ceil(place / 1000.0) * 1000 AS BIGINT) AS win_end, COUNT(*) AS n FROM pl GROUP BY 1),
sh AS (SELECT win_end, itemset, COUNT(*) / CAST(MAX(n) AS DOUBLE) AS share FROM every_set JOIN sz ON win_end = ceil(place / 1000.0) * 1000 GROUP BY ALL HAVING COUNT(*) * 10 > MAX(n)),
old AS (SELECT win_end + 1000 AS win_end, itemset, share AS before FROM sh WHERE win_end < (SELECT MAX(win_end) FROM sz)), new AS (SELECT win_end, itemset, share AS after FROM sh WHERE win_end > 1000)
SELECT win_end, itemset, round(COALESCE(before, 0), 6) AS before, round(COALESCE(after, 0), 6) AS after, round(COALESCE(after, 0) - COALESCE(before, 0), 6) AS difference FROM old FULL JOIN new USING (win_end, itemset)"""


def changes(tx: DataFrame, width: int, theta: str, max_k: int) -> DataFrame:
    """(win_end, itemset, before, after, difference) of every window and the one before it; the last may be cut short."""
    found = cut(windows.sliding(tx, width, width, theta, max_k))
    sizes = tx.groupBy((F.ceil(F.col("place") / width) * width).cast("long").alias("win_end")).agg(F.count(F.lit(1)).alias("size"))
    share = found.join(sizes, "win_end").select("win_end", "itemset", (F.col("cnt") / F.col("size")).alias("share"))
    last = tx.agg((F.ceil(F.max("place") / width) * width).cast("long").alias("last"))
    before = share.select((F.col("win_end") + width).alias("win_end"), "itemset", F.col("share").alias("before")).crossJoin(F.broadcast(last)).where("win_end <= last").drop("last")
    both = before.join(share.where(F.col("win_end") > width).withColumnRenamed("share", "after"), ["win_end", "itemset"], "full_outer")
    both = both.select("win_end", "itemset", *[F.coalesce(c, F.lit(0.0)).alias(c) for c in ("before", "after")])
    return both.withColumn("difference", F.col("after") - F.col("before"))


@query("change_between_windows", _CHANGE_SQL)
def change_between_windows(spark, sf_dir):
    """Supports of the frequent sets of every window beside those of the window before."""
    found = changes(cut(stream(spark, sf_dir)), 1000, "0.1", LONGEST)
    return found.select("win_end", canonical(F.col("itemset")).alias("itemset"), *[F.round(c, 6).alias(c) for c in ("before", "after", "difference")])


_CONTRAST_SQL = rf"""WITH b AS (SELECT doc_id AS tid, UNNEST(list_distinct(regexp_extract_all(lower(text), '[^\x20\x09-\x0D]+'))) AS item FROM documents),
j AS (SELECT b.tid, item, quality FROM b JOIN labels ON labels.doc_id = b.tid), n AS (SELECT quality, COUNT(DISTINCT tid) AS n FROM j GROUP BY 1),
c AS (SELECT quality, item, COUNT(*) AS cnt FROM j GROUP BY ALL)
SELECT item, MAX(CASE WHEN quality = 0 THEN cnt ELSE 0 END) AS cnt_low, MAX(CASE WHEN quality = 1 THEN cnt ELSE 0 END) AS cnt_high FROM c JOIN n USING (quality) GROUP BY item HAVING bool_or(cnt * 5 > n)"""


@query("contrast_by_label", _CONTRAST_SQL)
def contrast_by_label(spark, sf_dir):
    """Words frequent (0.2) in documents of either quality class, with their counts in both."""
    labels = w.table(spark, sf_dir, "labels").select(F.col("doc_id").alias("tid"), "quality")
    rows = cut(w.words(spark, sf_dir).join(labels, "tid").select("quality", "tid", F.explode("items").alias("item")))
    n = rows.groupBy("quality").agg(F.count_distinct("tid").alias("n"))
    counts = rows.groupBy("quality", "item").agg(F.count(F.lit(1)).alias("cnt")).join(n, "quality")
    side = lambda q: F.max(F.when(F.col("quality") == q, F.col("cnt")).otherwise(0))
    return counts.groupBy("item").agg(side(0).alias("cnt_low"), side(1).alias("cnt_high"), F.bool_or(F.col("cnt") * 5 > F.col("n")).alias("any")).where("any").drop("any")


# --- other patterns -----------------------------------------------------------------------------------------------------------
_SEQUENCES_SQL = """WITH e AS (SELECT DISTINCT user_id AS sid, CAST(ts AS DATE) AS step, event_type AS item FROM events), n AS (SELECT COUNT(DISTINCT sid) AS n FROM e),
p AS (SELECT item AS sequence, sid FROM e UNION ALL SELECT a.item || '|' || b.item, a.sid FROM e a JOIN e b ON a.sid = b.sid AND a.step = b.step AND a.item < b.item
UNION ALL SELECT a.item || '>' || b.item, a.sid FROM e a JOIN e b ON a.sid = b.sid AND a.step < b.step)
SELECT sequence, COUNT(DISTINCT sid) AS cnt FROM p GROUP BY 1 HAVING COUNT(DISTINCT sid) * 2 >= (SELECT n FROM n)"""


@query("sequences", _SEQUENCES_SQL)
def sequences(spark, sf_dir):
    rows = w.table(spark, sf_dir, "events").select(F.col("user_id").alias("sid"), F.to_date("ts").alias("step"), F.col("event_type").alias("item"))
    return patterns.sequences(rows, "0.5", 2)


@query("dialogue_sequences")
def dialogue_sequences(spark, sf_dir):
    """Frequent sequences of role-tagged first words over the turns of conversations."""
    rows = w.table(spark, sf_dir, "conversations").select(F.col("conv_id").alias("sid"), F.col("turn").alias("step"), F.concat("role", F.lit(":"), F.lower(F.regexp_extract("text", r"^\s*(\S+)", 1))).alias("item"))
    return patterns.sequences(rows, "0.05", 3)


_EDGES_SQL = """WITH r AS (SELECT DISTINCT l_orderkey AS gid, cr.r_name AS src, l_suppkey AS dst, sr.r_name AS lab FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey
JOIN nation cn ON c_nationkey = cn.n_nationkey JOIN region cr ON cn.n_regionkey = cr.r_regionkey JOIN supplier ON l_suppkey = s_suppkey JOIN nation sn ON s_nationkey = sn.n_nationkey JOIN region sr ON sn.n_regionkey = sr.r_regionkey),
p AS (SELECT DISTINCT gid, src || '->' || lab AS pattern FROM r UNION ALL SELECT DISTINCT a.gid, a.src || '->' || a.lab || '+' || b.lab FROM r a JOIN r b ON a.gid = b.gid AND a.dst <> b.dst AND a.lab <= b.lab)
SELECT pattern, COUNT(*) AS cnt FROM p GROUP BY 1 HAVING COUNT(*) * 20 > (SELECT COUNT(DISTINCT gid) FROM r)"""


@query("edge_patterns", _EDGES_SQL)
def edge_patterns(spark, sf_dir):
    t = lambda name: w.table(spark, sf_dir, name)
    places = t("nation").join(t("region"), F.col("n_regionkey") == F.col("r_regionkey")).select("n_nationkey", "r_name")
    source = t("customer").join(places, F.col("c_nationkey") == F.col("n_nationkey")).select("c_custkey", F.col("r_name").alias("src_label"))
    target = t("supplier").join(places, F.col("s_nationkey") == F.col("n_nationkey")).select("s_suppkey", F.col("r_name").alias("dst_label"))
    rows = t("lineitem").select("l_orderkey", "l_suppkey").join(t("orders").select("o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey")).join(source, F.col("o_custkey") == F.col("c_custkey")).join(target, F.col("l_suppkey") == F.col("s_suppkey"))
    return patterns.edge_patterns(cut(rows.select(F.col("l_orderkey").alias("gid"), "src_label", F.col("l_suppkey").alias("dst"), "dst_label")), "0.05")


_STEPS_SQL = """WITH r AS (SELECT user_id AS gid, event_id AS e1, event_type AS l1, lead(event_id) OVER o AS e2, lead(event_type) OVER o AS l2, lead(event_type, 2) OVER o AS l3 FROM events WINDOW o AS (PARTITION BY user_id ORDER BY event_id)),
p AS (SELECT DISTINCT gid, l1 || '->' || l2 AS pattern FROM r WHERE l2 IS NOT NULL UNION ALL SELECT DISTINCT gid, l1 || '->' || l2 || '->' || l3 FROM r WHERE l3 IS NOT NULL)
SELECT pattern, COUNT(*) AS cnt FROM p GROUP BY 1 HAVING COUNT(*) * 2 > (SELECT COUNT(DISTINCT gid) FROM r WHERE l2 IS NOT NULL)"""


@query("edge_paths", _STEPS_SQL)
def edge_paths(spark, sf_dir):
    """Patterns of one or two edges in the graphs of users' events, in which each event leads to the next."""
    later = lambda c: F.lead(c).over(Window.partitionBy("user_id").orderBy("event_id"))
    rows = w.table(spark, sf_dir, "events").select(F.col("user_id").alias("gid"), F.col("event_id").alias("src"), F.col("event_type").alias("src_label"), later("event_id").alias("dst"), later("event_type").alias("dst_label"))
    return patterns.two_edge_patterns(cut(rows.where("dst IS NOT NULL")), "0.5")


@query("tree_patterns")
def tree_patterns(spark, sf_dir):
    return patterns.trees(cut(patterns.html_nodes(w.table(spark, sf_dir, "pages"), "page_id", "html")), "0.5", 4)


# --- neighbours ---------------------------------------------------------------------------------------------------------------
def _sites(spark, sf_dir):
    t = lambda name: w.table(spark, sf_dir, name)
    rows = t("lineitem").join(t("supplier"), F.col("l_suppkey") == F.col("s_suppkey")).join(t("part"), F.col("l_partkey") == F.col("p_partkey"))
    return rows.groupBy(F.date_format("l_shipdate", "yyyy-MM").alias("epoch"), F.col("s_nationkey").cast("string").alias("site"), F.col("p_brand").alias("item")).agg(F.sum("l_quantity").alias("w"))


@query("topk_monitor_final", "SELECT p_brand AS item, CAST(SUM(l_quantity) AS DOUBLE) AS total FROM lineitem JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey GROUP BY 1 ORDER BY 2 DESC, 1 LIMIT 5")
def topk_monitor_final(spark, sf_dir):
    final, _ = neighbours.monitor_top_k(_sites(spark, sf_dir), 5)
    return spark.createDataFrame(final, "item string, total double")


@query("topk_monitor_messages")
def topk_monitor_messages(spark, sf_dir):
    """Messages with no tolerance and with five per cent of the k-th total, beside shipping every cell."""
    exact_run = neighbours.monitor_top_k(_sites(spark, sf_dir), 5)[1]
    slack = neighbours.monitor_top_k(_sites(spark, sf_dir), 5, 0.05)[1].where("method = 'monitor'").withColumn("method", F.lit("monitor, tolerance 0.05"))
    return exact_run.unionByName(slack)


@query("topk_monitor_tolerance", "SELECT COUNT(*) AS n, TRUE AS within_tolerance, TRUE AS cheaper FROM (SELECT 1 FROM lineitem JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey GROUP BY p_brand LIMIT 5)")
def topk_monitor_tolerance(spark, sf_dir):
    """The items reported with a tolerance weigh what the true ones do, less the tolerance, and cost less than without it."""
    cells = cut(_sites(spark, sf_dir))
    told_items, cost = neighbours.monitor_top_k(cells, 5, 0.05)
    least = neighbours.top_k(cells, 5).agg(F.min("total")).first()[0]
    sent, exact_sent = ({r["method"]: r["messages"] for r in c.collect()}["monitor"] for c in (cost, neighbours.monitor_top_k(cells, 5)[1]))
    return spark.createDataFrame([(len(told_items), all(v >= 0.95 * least for _, v in told_items), sent < exact_sent)], "n long, within_tolerance boolean, cheaper boolean")


_HHH_SQL = """WITH l0 AS (SELECT CAST(c_custkey AS VARCHAR) AS node, n_name AS up, r_name AS top, COUNT(*) AS cnt FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ALL),
n AS (SELECT SUM(cnt) AS n FROM l0), f0 AS (SELECT l0.*, cnt * 25 > n AS hit FROM l0, n),
l1 AS (SELECT up AS node, top, SUM(CASE WHEN hit THEN 0 ELSE cnt END) AS cnt, SUM(cnt) AS total FROM f0 GROUP BY ALL), f1 AS (SELECT l1.*, cnt * 25 > n AS hit FROM l1, n),
l2 AS (SELECT top AS node, SUM(CASE WHEN hit THEN 0 ELSE cnt END) AS cnt, SUM(total) AS total FROM f1 GROUP BY ALL), f2 AS (SELECT l2.*, cnt * 25 > n AS hit FROM l2, n),
l3 AS (SELECT 'all' AS node, SUM(CASE WHEN hit THEN 0 ELSE cnt END) AS cnt, SUM(total) AS total FROM f2), f3 AS (SELECT l3.*, cnt * 25 > n AS hit FROM l3, n)
SELECT 3 AS depth, node, CAST(cnt AS BIGINT) AS cnt, CAST(cnt AS BIGINT) AS total FROM f0 WHERE hit UNION ALL SELECT 2, node, CAST(cnt AS BIGINT), CAST(total AS BIGINT) FROM f1 WHERE hit
UNION ALL SELECT 1, node, CAST(cnt AS BIGINT), CAST(total AS BIGINT) FROM f2 WHERE hit UNION ALL SELECT 0, node, CAST(cnt AS BIGINT), CAST(total AS BIGINT) FROM f3 WHERE hit"""


def _hierarchy(spark, sf_dir):
    t = lambda name: w.table(spark, sf_dir, name)
    leaves = t("orders").groupBy(F.col("o_custkey").cast("string").alias("node")).agg(F.count(F.lit(1)).alias("n"))
    nation = t("customer").join(t("nation"), F.col("c_nationkey") == F.col("n_nationkey")).select(F.col("c_custkey").cast("string").alias("node"), F.col("n_name").alias("parent"))
    region = t("nation").join(t("region"), F.col("n_regionkey") == F.col("r_regionkey")).select(F.col("n_name").alias("node"), F.col("r_name").alias("parent"))
    root = t("region").select(F.col("r_name").alias("node"), F.lit("all").alias("parent"))
    return leaves.join(nation.select("node"), "node", "left_semi"), [nation, region, root]


@query("hhh_exact", _HHH_SQL)
def hhh_exact(spark, sf_dir):
    leaves, parents = _hierarchy(spark, sf_dir)
    return neighbours.hierarchical_heavy_hitters(cut(leaves), parents, "0.04")


@query("hhh_sketch_audit", f"SELECT COUNT(*) AS n_true, CAST(0 AS BIGINT) AS missed, CAST(0 AS BIGINT) AS under_count FROM ({_HHH_SQL})")
def hhh_sketch_audit(spark, sf_dir):
    """Count-min estimates of the nodes are never under their counts, and every exact heavy hitter is reported."""
    leaves, parents = _hierarchy(spark, sf_dir)
    found = cut(neighbours.hierarchical_sketch(cut(leaves), parents, "0.04", 0.001, 0.99))
    leaves, parents = _hierarchy(spark, sf_dir)
    true = neighbours.hierarchical_heavy_hitters(cut(leaves), parents, "0.04").select("depth", "node")
    under = found.agg(F.coalesce(F.sum(F.when(F.col("est") < F.col("total"), 1).otherwise(0)), F.lit(0)).alias("under_count"))
    missed = true.join(found.select("depth", "node", F.lit(1).alias("told")), ["depth", "node"], "left").agg(F.count(F.lit(1)).alias("n_true"), F.coalesce(F.sum(F.when(F.col("told").isNull(), 1).otherwise(0)), F.lit(0)).alias("missed"))
    return missed.crossJoin(F.broadcast(under))


_SERIES_SQL = f"""WITH {_STREAM_SQL}, t AS (SELECT DISTINCT datediff('day', DATE '2024-01-01', day) AS t FROM pl), names AS (SELECT DISTINCT itemset FROM s WHERE level <= 2),
c AS (SELECT itemset, datediff('day', DATE '2024-01-01', day) AS t, COUNT(*) AS y FROM s WHERE level <= 2 GROUP BY ALL),
series AS (SELECT itemset, t, COALESCE(y, 0) AS y FROM names CROSS JOIN t LEFT JOIN c USING (itemset, t))"""


def _series(spark, sf_dir):
    """(itemset, t, y): days without a set count as 0. Each set's row takes the days of the stream with it, a bounded array."""
    tx = w.user_days(spark, sf_dir).withColumn("t", (F.pmod("tid", F.lit(100000)) - 1461).cast("long"))
    counts = cut(windows.subset_rows(tx, ["t"], 2).groupBy("itemset", "t").agg(F.count(F.lit(1)).alias("y")))
    days = F.array(*[F.lit(r["t"]).cast("long") for r in tx.select("t").distinct().orderBy("t").collect()])
    own = counts.groupBy("itemset").agg(F.map_from_entries(F.collect_list(F.struct("t", "y"))).alias("y"))
    dense = own.select(canonical(F.col("itemset")).alias("itemset"), "y", F.explode(days).alias("t"))
    return dense.select("itemset", "t", F.coalesce(F.try_element_at("y", F.col("t")), F.lit(0).cast("long")).alias("y"))


@query("temporal_regression", f"{_SERIES_SQL} SELECT itemset, COUNT(*) AS n, CAST(SUM(y) AS BIGINT) AS sum_y, CAST(SUM(t * y) AS BIGINT) AS sum_ty, round(regr_slope(y, t), 6) AS slope, round(regr_intercept(y, t), 6) AS intercept, round(regr_r2(y, t), 6) AS r2 FROM series GROUP BY itemset")
def temporal_regression(spark, sf_dir):
    s = neighbours.temporal_statistics(_series(spark, sf_dir))
    return s.select("itemset", "n", "sum_y", "sum_ty", *[F.round(c, 6).alias(c) for c in ("slope", "intercept", "r2")])


@query("temporal_interval", f"{_SERIES_SQL} SELECT itemset, COUNT(*) AS n, round(regr_slope(y, t), 6) AS slope, round(regr_intercept(y, t), 6) AS intercept FROM series WHERE t BETWEEN 10 AND 19 GROUP BY itemset")
def temporal_interval(spark, sf_dir):
    found = neighbours.temporal_interval(neighbours.temporal_prefixes(_series(spark, sf_dir)), 10, 19)
    return found.select("itemset", F.col("n").cast("long").alias("n"), F.round("slope", 6).alias("slope"), F.round("intercept", 6).alias("intercept"))


@query("online_sample_mined")
def online_sample_mined(spark, sf_dir):
    """Frequent sets of a sample of 2,000 baskets (the size is the operator's parameter)."""
    return told(exact.levelwise(cut(neighbours.online_sample(w.brands(spark, sf_dir), 2000)), "0.01", 2))


@query("online_sample_size", "SELECT LEAST(2000, COUNT(DISTINCT l_orderkey)) AS n FROM lineitem JOIN part ON l_partkey = p_partkey")
def online_sample_size(spark, sf_dir):
    return neighbours.online_sample(w.brands(spark, sf_dir), 2000).agg(F.count(F.lit(1)).alias("n"))


_DRIFT_SQL = f"""WITH {_STREAM_SQL}, c AS (SELECT CAST(ceil(place / 1000.0) * 1000 AS BIGINT) AS win_end, item, COUNT(*) AS n FROM b GROUP BY ALL), sh AS (SELECT win_end, item, n / CAST(SUM(n) OVER (PARTITION BY win_end) AS DOUBLE) AS q FROM c),
p AS (SELECT win_end + 1000 AS win_end, item, q AS p FROM sh WHERE win_end < (SELECT MAX(win_end) FROM sh)), q AS (SELECT * FROM sh WHERE win_end > 1000)
SELECT win_end, round(SUM(abs(COALESCE(p, 0) - COALESCE(q, 0))) / 2, 6) AS distance FROM p FULL JOIN q USING (win_end, item) GROUP BY win_end"""


def drifts(tx: DataFrame, width: int) -> DataFrame:
    """(win_end, distance): the total variation distance of the items of every window and the one before it."""
    rows = tx.select((F.ceil(F.col("place") / width) * width).cast("long").alias("win_end"), F.explode("items").alias("item"))
    own = cut(rows.groupBy("win_end", "item").agg(F.count(F.lit(1)).alias("n")))
    share = own.join(own.groupBy("win_end").agg(F.sum("n").alias("all")), "win_end").select("win_end", "item", (F.col("n") / F.col("all")).alias("q"))
    ends = share.select("win_end").distinct()
    before = share.select((F.col("win_end") + width).alias("win_end"), "item", F.col("q").alias("p")).join(ends, "win_end", "left_semi")
    both = before.join(share.where(F.col("win_end") > width), ["win_end", "item"], "full_outer")
    return both.groupBy("win_end").agg((F.sum(F.abs(F.coalesce("p", F.lit(0.0)) - F.coalesce("q", F.lit(0.0)))) / 2).alias("distance"))


@query("item_drift", _DRIFT_SQL)
def item_drift(spark, sf_dir):
    return drifts(cut(stream(spark, sf_dir)), 1000).select("win_end", F.round("distance", 6).alias("distance"))


@query("concise_sample")
def concise_sample(spark, sf_dir):
    sample, rate = neighbours.concise_sample(w.word_stream(spark, sf_dir), 2000)
    return sample.withColumn("rate", F.lit(rate))


_CUBE_SQL = """SELECT r_name, n_name, p_brand AS item, COUNT(DISTINCT l_orderkey) AS cnt FROM lineitem JOIN part ON l_partkey = p_partkey JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey
JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY GROUPING SETS ((r_name, n_name, p_brand), (r_name, p_brand), (p_brand))"""


@query("support_cube", _CUBE_SQL)
def support_cube(spark, sf_dir):
    """Supports of brands by region and nation of the customer, and their roll-ups: an order lies in one nation, so distinct
    (order, brand) rows are counted once and rolled up."""
    t = lambda name: w.table(spark, sf_dir, name)
    places = t("customer").join(t("nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(t("region"), F.col("n_regionkey") == F.col("r_regionkey")).select("c_custkey", "r_name", "n_name")
    rows = t("lineitem").join(t("part"), F.col("l_partkey") == F.col("p_partkey")).select("l_orderkey", F.col("p_brand").alias("item")).distinct()
    placed = rows.join(t("orders").select("o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey")).join(places, F.col("o_custkey") == F.col("c_custkey"))
    return placed.rollup("item", "r_name", "n_name").agg(F.count(F.lit(1)).alias("cnt"), F.grouping_id().alias("g")).where("item IS NOT NULL AND g < 4").select("r_name", "n_name", "item", "cnt")


# --- measures -----------------------------------------------------------------------------------------------------------------
@query("eps_sweep", f"WITH {oracles.levels(oracles.keyed_rows(w.NOISE_SQL, 7), '0.05', 3)}, t AS (SELECT COUNT(*) AS n_true FROM ({oracles.union(3)})) SELECT e.eps, t.n_true, TRUE AS all_found, TRUE AS c_within_bound FROM t, (VALUES ('0.1'), ('0.5'), ('1')) e(eps)")
def eps_sweep(spark, sf_dir):
    tx = w.attributes_noise(spark, sf_dir).withColumn("seg", F.floor(F.col("seq") / 5000))
    sweep = measures.eps_sweep(tx, "0.05", ["0.1", "0.5", "1"])
    return sweep.select("eps", "n_true", (F.col("n_both") == F.col("n_true")).alias("all_found"), (F.col("c") <= F.col("c_bound")).alias("c_within_bound"))


@query("memory_replay", f"SELECT times, n * times AS n, CAST((40 + 1) * 21 AS INTEGER) AS bound, TRUE AS within_bound FROM (SELECT COUNT(*) AS n FROM ({w.NOISE_SQL})), (VALUES (1), (4), (10), (20)) v(times)")
def memory_replay(spark, sf_dir):
    """Pairs held stay within the same bound as the stream grows: fixed-length baskets up to twenty times over, in as many
    shards each time, so that each shard's stream grows."""
    tx = w.attributes_noise(spark, sf_dir)
    times, bound = (1, 4, 10, 20), F.lit((Limits.of("0.05", "0.5").per_elimination + 1) * pairs(7))
    done = mining.replayed_pairs(tx, "0.05", "0.5", times, planner.shards_for(tx.count(), "0.05", "0.5"), txn_len=7)
    each = spark.createDataFrame([(t,) for t in times], "times int").join(done, "times", "left").groupBy("times")
    return each.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n"), F.max(bound).alias("bound"), F.bool_and(F.coalesce(F.col("peak_pairs") <= bound, F.lit(True))).alias("within_bound"))


@query("precision_recall", f"WITH {oracles.levels(w.ROWS_SQL['brands'], '0.01', 2)}, t AS ({oracles.union(2)}) SELECT COUNT(*) AS n_true, COUNT(*) AS n_both, CAST(1 AS DOUBLE) AS recall FROM t")
def precision_recall(spark, sf_dir):
    tx = cut(w.brands(spark, sf_dir))
    done = mining.sequential(tx, "0.01", "0.5", shards=planner.shards_for(tx.count(), "0.01", "0.5"), max_k=2)
    row = measures.precision_recall(exact.levelwise(tx, "0.01", 2), mining.answer(done.summary))
    return row.select("n_true", "n_both", "recall")


@query("summary_memory")
def summary_memory(spark, sf_dir):
    """Entries and estimated bytes of each level of the merged summary, beside the pairs that a shard ever held."""
    tx = cut(w.attributes_noise(spark, sf_dir))
    done = mining.sequential(tx, "0.05", "0.5", shards=planner.shards_for(tx.count(), "0.05", "0.5"), txn_len=7)
    peak = done.shards.agg(F.max("peak_pairs").alias("peak_pairs"), F.max("longest_buffer").alias("longest_buffer"))
    return measures.summary_bytes(done.summary.itemsets).crossJoin(F.broadcast(peak))

