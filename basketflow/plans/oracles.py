"""SQL for the oracles: exact frequent sets, segment elimination and audits, recomputed from the tables."""

from __future__ import annotations

from basketflow.functions.thresholds import Limits, Number, fraction


def over(count: str, n: str, theta: Number, boundary: str = "gt") -> str:
    t = fraction(theta)
    return f"{count} * {t.denominator} {'>' if boundary == 'gt' else '>='} {n} * {t.numerator}"


def _names(k: int) -> str:
    return ", ".join(f"i{j}" for j in range(1, k + 1))


def _subset_joins(k: int) -> str:
    """Joins that keep k-sets whose (k-1)-subsets are all in the level below."""
    out = []
    for gone in range(1, k + 1):
        rest = [j for j in range(1, k + 1) if j != gone]
        out.append(f"JOIN l{k - 1} s{gone} ON " + " AND ".join(f"s{gone}.i{p} = x{j}.item" for p, j in enumerate(rest, 1)))
    return " ".join(out)


def levels(rows: str, theta: Number, max_k: int, boundary: str = "gt", total: str | None = None) -> str:
    """CTEs b (distinct tid, item), n, l1..lk for the (tid, item) rows of ``rows``."""
    parts = [f"b AS (SELECT DISTINCT tid, CAST(item AS VARCHAR) AS item FROM ({rows}))", f"n AS ({total or 'SELECT COUNT(DISTINCT tid) AS n FROM b'})"]
    parts.append(f"l1 AS (SELECT item AS i1, COUNT(*) AS cnt FROM b GROUP BY 1 HAVING {over('COUNT(*)', '(SELECT n FROM n)', theta, boundary)})")
    parts.append("f AS (SELECT b.* FROM b JOIN l1 ON b.item = l1.i1)")
    for k in range(2, max_k + 1):
        select = ", ".join(f"x{j}.item AS i{j}" for j in range(1, k + 1))
        joins = " ".join(f"JOIN f x{j} ON x{j}.tid = x1.tid AND x{j}.item > x{j - 1}.item" for j in range(2, k + 1))
        parts.append(f"l{k} AS (SELECT {select}, COUNT(*) AS cnt FROM f x1 {joins} {_subset_joins(k) if k > 2 else ''} GROUP BY ALL HAVING {over('COUNT(*)', '(SELECT n FROM n)', theta, boundary)})")
    return ",\n".join(parts)


def union(max_k: int, prefix: str = "l", cnt: str = "cnt") -> str:
    return " UNION ALL ".join(f"SELECT {k} AS level, concat_ws('|', {_names(k)}) AS itemset, {cnt} AS cnt FROM {prefix}{k}" for k in range(1, max_k + 1))


def frequent(rows: str, theta: Number, max_k: int, boundary: str = "gt") -> str:
    """level, itemset, cnt of all frequent sets up to ``max_k`` items."""
    return f"WITH {levels(rows, theta, max_k, boundary)}\n{union(max_k)}"


def audited(rows: str, theta: Number, max_k: int, boundary: str = "gt", false_negatives: bool = True) -> str:
    """The audit that a miner with its guarantee gives: exact n_true, nothing missed, below the floor or outside its bounds."""
    fn = "CAST(0 AS BIGINT) AS false_negatives, " if false_negatives else ""
    return f"""WITH {levels(rows, theta, max_k, boundary)},
found AS ({union(max_k)}), lv AS (SELECT CAST(UNNEST(range(1, {max_k + 1})) AS INTEGER) AS level)
SELECT lv.level, COUNT(found.cnt) AS n_true, {fn}CAST(0 AS BIGINT) AS below_floor, CAST(0 AS BIGINT) AS outside_interval, TRUE AS c_within_bound FROM lv LEFT JOIN found USING (level) GROUP BY lv.level"""


def audited_items(rows: str, theta: Number, boundary: str = "gt") -> str:
    return f"""WITH s AS ({rows}), c AS (SELECT item, COUNT(*) AS cnt FROM s GROUP BY 1), n AS (SELECT COUNT(*) AS n FROM s)
SELECT COUNT(*) AS n_true, CAST(0 AS BIGINT) AS false_negatives, CAST(0 AS BIGINT) AS below_floor, CAST(0 AS BIGINT) AS outside_interval, TRUE AS c_within_bound FROM c, n WHERE {over('cnt', 'n', theta, boundary)}"""


def keyed_rows(rows: str, columns: int, seg: str = "0") -> str:
    """(tid, seg, item) from rows of attributes a1..an, each row a transaction."""
    return f"SELECT tid, {seg} AS seg, UNNEST([{', '.join(f'a{j}' for j in range(1, columns + 1))}]) AS item FROM (SELECT row_number() OVER () AS tid, * FROM ({rows}))"


def segments(rows: str, theta: Number, eps_rel: Number, reduction: str = "minimal", keep: str = "subtract", items_first: bool = True, deepest: int = 4) -> str:
    """Segment elimination up to ``deepest`` items over (tid, seg, item) rows: level, itemset, cnt, cnt_upper. With ``items_first`` only
    items that are frequent on their own make pairs."""
    limits = Limits.of(theta, eps_rel)
    te = limits.theta * limits.eps_rel
    num, den = limits.theta.numerator, limits.theta.denominator
    own = f"SELECT b.* FROM b JOIN (SELECT item FROM b GROUP BY item HAVING COUNT(*) * {den} > (SELECT COUNT(DISTINCT tid) FROM b) * {num}) USING (item)" if items_first else "SELECT * FROM b"
    kept = "cnt - c_g" if keep == "subtract" else "cnt"
    if reduction == "minimal":
        cut = f"""m AS (SELECT seg, ({limits.per_elimination} * x + n - 1) // n AS m FROM g),
r AS (SELECT seg, cnt, row_number() OVER (PARTITION BY seg ORDER BY cnt DESC) AS rn FROM p2),
cg AS (SELECT g.seg, g.n, COALESCE(r.cnt, 0) AS c_g FROM g JOIN m USING (seg) LEFT JOIN r ON r.seg = g.seg AND r.rn = m.m)"""
    else:
        cut = f"cg AS (SELECT seg, n, (n * {te.numerator}) // {te.denominator} AS c_g FROM g)"
    parts = []
    for k in range(3, deepest + 1):
        names = ", ".join(f"x{j}.item AS i{j}" for j in range(1, k + 1))
        joins = " ".join(f"JOIN f x{j} ON x{j}.tid = x1.tid AND x{j}.item > x{j - 1}.item" for j in range(2, k + 1))
        below = " ".join(f"JOIN s{k - 1} q{gone} ON q{gone}.seg = x1.seg AND " + " AND ".join(f"q{gone}.i{p} = x{j}.item" for p, j in enumerate([j for j in range(1, k + 1) if j != gone], 1)) for gone in range(1, k + 1))
        parts.append(f"t{k} AS (SELECT x1.seg, {names}, COUNT(*) AS cnt FROM f x1 {joins} {below} GROUP BY ALL), s{k} AS (SELECT t{k}.*, c_g FROM t{k} JOIN cg USING (seg) WHERE cnt > c_g),")
    deeper = "\n".join(parts)
    sums = " UNION ALL ".join(f"SELECT {k} AS level, concat_ws('|', {_names(k)}) AS itemset, CAST(SUM({kept}) AS BIGINT) AS cnt FROM s{k} GROUP BY ALL" for k in range(2, deepest + 1))
    return f"""WITH b AS (SELECT DISTINCT tid, seg, CAST(item AS VARCHAR) AS item FROM ({rows})),
f AS ({own}),
g AS (SELECT seg, n, COALESCE(x, 0) AS x FROM (SELECT seg, COUNT(DISTINCT tid) AS n FROM b GROUP BY seg) LEFT JOIN (SELECT seg, CAST(SUM(len * (len - 1) // 2) AS BIGINT) AS x FROM (SELECT seg, tid, COUNT(*) AS len FROM f GROUP BY ALL) GROUP BY seg) USING (seg)),
p2 AS (SELECT x1.seg, x1.item AS i1, x2.item AS i2, COUNT(*) AS cnt FROM f x1 JOIN f x2 ON x2.tid = x1.tid AND x2.item > x1.item GROUP BY ALL),
{cut},
s2 AS (SELECT p2.seg, i1, i2, cnt, c_g FROM p2 JOIN cg USING (seg) WHERE cnt > c_g),
{deeper}
tot AS (SELECT CAST(SUM(n) AS BIGINT) AS n, CAST(SUM(c_g) AS BIGINT) AS c FROM cg),
sums AS ({sums})
SELECT level, itemset, cnt, cnt + c AS cnt_upper FROM sums, tot WHERE cnt >= (n * {num}) // {den} + 1 - c
UNION ALL SELECT 1, item, COUNT(*), COUNT(*) FROM b GROUP BY item HAVING COUNT(*) * {den} > (SELECT n FROM tot) * {num}"""
