"""Registered queries over the given tables, each with the SQL that must give the same rows where SQL can."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from shroudset.functions.masks import bits, itemset_match, register_table_functions
from shroudset.functions.noise import geometric_column, gumbel_column, laplace_column, sql_gumbel, sql_laplace, sql_uniform, uniform_column
from shroudset.operators import baselines, exact, filtering, metrics, preprocess, search
from shroudset.operators.budget import Ledger, estimate_extensions, extension_cases, split_budget
from shroudset.operators.mechanisms import exp_mech, exp_mech_topc, laplace
from shroudset.operators.patterns import Patterns, pattern_table
from shroudset.operators.preprocess import Randomness
from shroudset.operators.selection import Draws, SequenceMechanism
from shroudset.plans import experiments
from shroudset.plans.pipeline import MinerConfig, mine_topk, prepare
from shroudset.sources.tables import Transactions, from_arrays, read_table
from shroudset.sources.workloads import BUILDERS, SQL, sql_transactions, workload

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLE_SQL: dict[str, str] = {}
SEED, RND = 7, Randomness(7)
BRANDS = "order_brands"


def query(sql: str | None = None, name: str | None = None) -> Callable[[Query], Query]:
    def put(f: Query) -> Query:
        key = name or f.__name__
        QUERIES[key] = f
        if sql:
            ORACLE_SQL[key] = sql
        return f

    return put


def _long(c: str | Column) -> Column:
    return (F.col(c) if isinstance(c, str) else c).cast("bigint")


def _text(patterns: Patterns, mask: int) -> str:
    return "|".join(sorted(patterns.names(mask)))


def _with(name: str, public: bool = True) -> str:
    """Common tables: t transactions, i item supports with canonical rank from 0."""
    return f"WITH t AS ({sql_transactions(name, public)}), i AS (SELECT item, n, row_number() OVER (ORDER BY n DESC, item) - 1 AS r FROM (SELECT item, count(*) AS n FROM t GROUP BY item))"


# Builders

for _name in BUILDERS:
    def _tx(spark: SparkSession, d: str, w: str = _name) -> DataFrame:
        tx = workload(spark, d, w, public=False).df
        return tx.select("tid", _long(F.size("items")).alias("n_items"), F.md5(F.array_join("items", "|")).alias("items_md5"))

    query(f"SELECT tid, count(*) AS n_items, md5(string_agg(item, '|' ORDER BY item)) AS items_md5 FROM ({SQL[_name]}) GROUP BY tid", f"tx_{_name}")(_tx)


@query(f"SELECT tid, count(*) AS n_items, md5(string_agg(item, '|' ORDER BY item)) AS items_md5 FROM ({sql_transactions('doc_words')}) GROUP BY tid")
def tx_doc_words_public(spark: SparkSession, d: str) -> DataFrame:
    tx = workload(spark, d, "doc_words").df
    return tx.select("tid", _long(F.size("items")).alias("n_items"), F.md5(F.array_join("items", "|")).alias("items_md5"))


_STATS = ("doc_words", "conv_words", "order_brands", "cust_brands", "cust_brand_type", "order_attrs", "emb_signs", "user_event_hours")


@query(" UNION ALL ".join(f"SELECT '{w}' AS workload, count(*) AS transactions, max(n) AS longest, round(avg(n), 6) AS mean_length, round(quantile_cont(n, 0.85), 6) AS p85, (SELECT count(DISTINCT item) FROM ({SQL[w]})) AS items FROM (SELECT tid, count(*) AS n FROM ({SQL[w]}) GROUP BY tid)" for w in _STATS))
def workload_stats(spark: SparkSession, d: str) -> DataFrame:
    out = None
    for w in _STATS:
        p = exact.workload_profile(workload(spark, d, w, public=False).df).select(F.lit(w).alias("workload"), "transactions", "longest", F.round("mean_length", 6).alias("mean_length"), F.round("p85", 6).alias("p85"), "items")
        out = p if out is None else out.unionByName(p)
    return out


# Exact statistics


@query(_with("doc_words") + " SELECT item, n FROM i")
def item_supports(spark: SparkSession, d: str) -> DataFrame:
    return exact.item_supports(workload(spark, d, "doc_words").df)


@query(f"SELECT count(*) AS n FROM (SELECT tid FROM ({SQL[BRANDS]}) WHERE item IN ('Brand#1', 'Brand#2') GROUP BY tid HAVING count(*) = 2)")
def itemset_support(spark: SparkSession, d: str) -> DataFrame:
    return workload(spark, d, BRANDS).df.filter(itemset_match(F.col("items"), ["Brand#1", "Brand#2"])).agg(F.count("*").alias("n"))


_PAIRS = "p AS (SELECT a.item || '|' || b.item AS itemset, count(*) AS n FROM t AS a JOIN t AS b ON a.tid = b.tid AND a.item < b.item GROUP BY a.item, b.item)"


@query(_with(BRANDS) + f", {_PAIRS} SELECT itemset, n FROM p")
def pair_supports(spark: SparkSession, d: str) -> DataFrame:
    tx = workload(spark, d, BRANDS)
    return baselines.all_sets(tx.df, tx.universe, 2).filter("n > 0")


def _levels(top: int) -> str:
    """All sets of up to four items over the items that can matter, in canonical order."""
    return f"""
, one AS (SELECT item, n, r FROM i WHERE r < {top}),
s AS (SELECT t.tid, one.item, one.r, one.n FROM t JOIN one USING (item)),
two AS (SELECT a.r AS r1, b.r AS r2, count(*) AS n FROM s AS a JOIN s AS b ON a.tid = b.tid AND a.r < b.r GROUP BY a.r, b.r),
bar AS (SELECT coalesce(min(n), 0) AS n FROM (SELECT n FROM (SELECT n FROM one UNION ALL SELECT n FROM two) ORDER BY n DESC LIMIT {top})),
f AS (SELECT s.tid, s.r FROM s, bar WHERE s.n >= bar.n),
three AS (SELECT a.r AS r1, b.r AS r2, c.r AS r3, count(*) AS n FROM f AS a JOIN f AS b ON a.tid = b.tid AND a.r < b.r JOIN f AS c ON a.tid = c.tid AND b.r < c.r GROUP BY ALL),
four AS (SELECT a.r AS r1, b.r AS r2, c.r AS r3, e.r AS r4, count(*) AS n FROM f AS a JOIN f AS b ON a.tid = b.tid AND a.r < b.r JOIN f AS c ON a.tid = c.tid AND b.r < c.r JOIN f AS e ON a.tid = e.tid AND c.r < e.r GROUP BY ALL),
every AS (SELECT n, 1 AS size, r AS r1, -1 AS r2, -1 AS r3, -1 AS r4 FROM one UNION ALL SELECT n, 2, r1, r2, -1, -1 FROM two UNION ALL SELECT n, 3, r1, r2, r3, -1 FROM three UNION ALL SELECT n, 4, r1, r2, r3, r4 FROM four),
best AS (SELECT *, row_number() OVER (ORDER BY n DESC, size, r1, r2, r3, r4) AS place FROM every QUALIFY place <= {top}),
named AS (SELECT place, size, n, (SELECT string_agg(item, '|' ORDER BY item) FROM one WHERE r IN (r1, r2, r3, r4)) AS itemset FROM best)"""


def _topk(spark: SparkSession, d: str, w: str, k: int) -> DataFrame:
    truth = exact.exact_topk(workload(spark, d, w, public=False).df, k)
    rows = [(place, m.bit_count(), n, "|".join(sorted(truth.items[r] for r in bits(m)))) for place, (m, n) in enumerate(truth.sets, 1)]
    return spark.createDataFrame(rows, "place long, size int, n long, itemset string")


@query(_with(BRANDS, False) + _levels(50) + " SELECT place, size, n, itemset FROM named")
def exact_topk_order_brands(spark: SparkSession, d: str) -> DataFrame:
    return _topk(spark, d, BRANDS, 50)


@query(_with("doc_words", False) + _levels(50) + " SELECT place, size, n, itemset FROM named")
def exact_topk_doc_words(spark: SparkSession, d: str) -> DataFrame:
    return _topk(spark, d, "doc_words", 50)


@query(_with(BRANDS, False) + _levels(50) + " SELECT 50::BIGINT AS k, min(n) AS tau, (SELECT count(*) FROM one WHERE r IN (SELECT r1 FROM best UNION SELECT r2 FROM best UNION SELECT r3 FROM best)) AS frequent_items, max(size)::BIGINT AS longest FROM best")
def tau(spark: SparkSession, d: str) -> DataFrame:
    t = exact.exact_topk(workload(spark, d, BRANDS, public=False).df, 50)
    return spark.createDataFrame([(50, t.tau, t.union_size, t.longest)], "k long, tau long, frequent_items long, longest long")


@query(_with("doc_words", False) + _levels(50) + " SELECT item FROM one WHERE r IN (SELECT r1 FROM best UNION SELECT r2 FROM best UNION SELECT r3 FROM best UNION SELECT r4 FROM best)")
def frequent_item_union(spark: SparkSession, d: str) -> DataFrame:
    t = exact.exact_topk(workload(spark, d, "doc_words", public=False).df, 50)
    return spark.createDataFrame([(x,) for x in sorted(set().union(*t.named()))], "item string")


def _best_by_size_sql(w: str, m_max: int) -> str:
    """Counts of all itemsets of each size by self joins, the largest of each."""
    sizes = ["SELECT 1::BIGINT AS size, max(n) AS best FROM i"]
    for m in range(2, m_max + 1):
        joins = " ".join(f"JOIN s AS s{k} ON s{k - 1}.tid = s{k}.tid AND s{k - 1}.r < s{k}.r" for k in range(1, m))
        sizes.append(f"SELECT {m}, max(n) FROM (SELECT count(*) AS n FROM s AS s0 {joins} GROUP BY {', '.join(f's{k}.r' for k in range(m))})")
    return _with(w) + ", s AS (SELECT t.tid, i.r FROM t JOIN i USING (item)) " + " UNION ALL ".join(sizes)


def _best_by_size(w: str, m_max: int) -> None:
    def run(spark: SparkSession, d: str) -> DataFrame:
        tx = workload(spark, d, w).df
        supports = exact.item_supports(tx).persist()
        y = exact.best_supports(tx, supports, m_max)
        supports.unpersist()
        return spark.createDataFrame([(i, int(n)) for i, n in enumerate(y, 1)], "size long, best long")

    query(_best_by_size_sql(w, m_max), "best_by_size" if w == BRANDS else f"best_by_size_{w}")(run)


for _w, _m in ((BRANDS, 5), ("order_attrs", 5), ("doc_words", 2)):
    _best_by_size(_w, _m)


def _patterns(tx: Transactions, n: int) -> Patterns:
    items = [x for x, _ in exact.top_items(exact.item_supports(tx.df), n)]
    return Patterns(pattern_table(tx.df, items), items)


#: Sixteen transactions of the worked example: own data, for tests.
TOY = [["1", "2"]] * 6 + [["2", "3", "4"]] * 5 + [["1"]] * 2 + [["1", "3"], ["1", "4"], ["1", "2", "3"]]


def toy(spark: SparkSession) -> Transactions:
    return from_arrays(spark.createDataFrame([(str(k), x) for k, x in enumerate(TOY)], "tid string, items array<string>"))


#: Sets of up to four of the most frequent brands whose support is that share of the transactions, and the brands.
_SHARE = 270


def _brand_sets(items: int) -> str:
    return _with(BRANDS) + f""", m AS (SELECT tid, sum(1::BIGINT << r)::BIGINT AS mask FROM t JOIN i USING (item) WHERE r < {items} GROUP BY tid),
q AS (SELECT part, n, (SELECT string_agg(item, '|' ORDER BY item) FROM i WHERE r < {items} AND (part >> r) & 1 = 1) AS itemset
 FROM (SELECT part, count(tid) AS n FROM range(1, {1 << items}) AS s(part) LEFT JOIN m ON (mask & part) = part WHERE bit_count(part) <= 4 GROUP BY part)
 WHERE bit_count(part) = 1 OR n >= (SELECT greatest(count(DISTINCT tid) // {_SHARE}, 1) FROM t)),
b AS (SELECT part, itemset FROM q AS x WHERE NOT EXISTS (SELECT 1 FROM q AS y WHERE y.part <> x.part AND (y.part & x.part) = x.part))"""


def _brand_search(spark: SparkSession, d: str, items: int) -> tuple[search.Found, Patterns]:
    patterns = _patterns(workload(spark, d, BRANDS), items)
    tau = max((patterns.df.agg(F.sum("cnt")).first()[0] or 0) // _SHARE, 1)
    return search.maximal_search(patterns, 4, SequenceMechanism(tau, 0, 0, 0, Draws(0, "off"))), patterns


@query(_brand_sets(6) + " SELECT itemset FROM b")
def maximal_noise_off(spark: SparkSession, d: str) -> DataFrame:
    found, p = _brand_search(spark, d, 6)
    return spark.createDataFrame([(_text(p, b),) for b in found.bases], "itemset string")


@query(_brand_sets(6) + " SELECT itemset, n FROM q")
def candidates_noise_off(spark: SparkSession, d: str) -> DataFrame:
    found, p = _brand_search(spark, d, 6)
    sets = sorted(found.candidates)
    return spark.createDataFrame([(_text(p, s), int(n)) for s, n in zip(sets, p.supports(sets), strict=True)], "itemset string, n long")


@query(_with(BRANDS) + ", h AS (SELECT least(n, 30) AS len, count(*) AS n FROM (SELECT tid, count(*) AS n FROM t GROUP BY tid) GROUP BY 1) SELECT r.len::INTEGER AS len, coalesce(h.n, 0) AS n FROM range(1, 31) AS r(len) LEFT JOIN h ON h.len = r.len")
def length_histogram(spark: SparkSession, d: str) -> DataFrame:
    return preprocess.length_histogram(workload(spark, d, BRANDS).df, 30)


@query(_with("doc_words") + " SELECT n, count(*) AS items, min(r) + 1 AS first, max(r) + 1 AS last FROM i GROUP BY n")
def support_histogram(spark: SparkSession, d: str) -> DataFrame:
    h = preprocess.support_histogram(exact.item_supports(workload(spark, d, "doc_words").df))
    return h.select("n", "items", _long("first").alias("first"), _long("last").alias("last"))


@query(_with(BRANDS) + " SELECT mask, count(*) AS cnt FROM (SELECT tid, sum(1::BIGINT << r)::BIGINT AS mask FROM t JOIN i USING (item) GROUP BY tid) GROUP BY mask")
def pattern_counts(spark: SparkSession, d: str) -> DataFrame:
    tx = workload(spark, d, BRANDS)
    items = [x for x, _ in exact.top_items(exact.item_supports(tx.df), 25)]
    return pattern_table(tx.df, items).select(F.col("mask")[0].alias("mask"), "cnt")


@query(_with(BRANDS) + ", m AS (SELECT tid, sum(1::BIGINT << r)::BIGINT AS mask FROM t JOIN i USING (item) WHERE r < 10 GROUP BY tid) SELECT part, count(*) AS support FROM m JOIN range(1, 1024) AS s(part) ON (mask & part) = part GROUP BY part")
def subset_supports(spark: SparkSession, d: str) -> DataFrame:
    """Supports of all sets over ten brands by the table function: patterns first, so a set is listed once for each pattern."""
    register_table_functions(spark)
    tx = workload(spark, d, BRANDS)
    items = [x for x, _ in exact.top_items(exact.item_supports(tx.df), 10)]
    counted = pattern_table(tx.df, items).select(F.col("mask")[0].alias("mask"), "cnt")
    return spark.sql("SELECT s.part, sum(p.cnt) AS support FROM {counted} p, LATERAL subsets(p.mask) s GROUP BY s.part", counted=counted)


# Noise and mechanisms

_USERS = "SELECT i AS id, {} AS x FROM (SELECT DISTINCT user_id AS i FROM events WHERE user_id IS NOT NULL)"


def _ids(spark: SparkSession, d: str, value: Column) -> DataFrame:
    """One draw for each user with an event."""
    users = read_table(spark, d, "events").select(F.col("user_id").alias("id")).filter("id IS NOT NULL").distinct()
    return users.select("id", F.round(value, 6).alias("x"))


_U = sql_uniform(SEED, "'u'", "i::VARCHAR")


@query(_USERS.format(f"round({_U}, 6)"))
def noise_uniform(spark: SparkSession, d: str) -> DataFrame:
    return _ids(spark, d, uniform_column(SEED, "u", F.col("id")))


@query(_USERS.format(f"round({sql_laplace(_U, 3.0)}, 6)"))
def noise_laplace(spark: SparkSession, d: str) -> DataFrame:
    return _ids(spark, d, laplace_column(uniform_column(SEED, "u", F.col("id")), 3.0))


@query(_USERS.format(f"round({sql_gumbel(_U)}, 6)"))
def noise_gumbel(spark: SparkSession, d: str) -> DataFrame:
    return _ids(spark, d, gumbel_column(uniform_column(SEED, "u", F.col("id"))))


@query(_USERS.format(f"round(floor(-ln({_U}) * 4.0) - floor(-ln({sql_uniform(SEED, chr(39) + 'w' + chr(39), 'i::VARCHAR')}) * 4.0), 6)"))
def noise_geometric(spark: SparkSession, d: str) -> DataFrame:
    return _ids(spark, d, geometric_column(uniform_column(SEED, "u", F.col("id")), uniform_column(SEED, "w", F.col("id")), 4.0).cast("double"))


def _lap(name: str, key: str, scale: object) -> str:
    return sql_laplace(sql_uniform(SEED, f"'{name}'", key), scale)


def _gum(name: str, key: str) -> str:
    return sql_gumbel(sql_uniform(SEED, f"'{name}'", key))


@query(_with(BRANDS) + f" SELECT item, round(n + {_lap('laplace', 'item', 6 / 0.5)}, 6) AS noisy FROM i")
def lm_item_supports(spark: SparkSession, d: str) -> DataFrame:
    out = laplace(exact.item_supports(workload(spark, d, BRANDS).df), "n", 6, 0.5, ["item"], SEED)
    return out.select("item", F.round("noisy", 6).alias("noisy"))


@query(_with(BRANDS) + f" SELECT item FROM i ORDER BY 0.005 * n + {_gum('em', 'item')} DESC LIMIT 1")
def em_single(spark: SparkSession, d: str) -> DataFrame:
    return exp_mech(exact.item_supports(workload(spark, d, BRANDS).df), "n", 1, 0.01, ["item"], SEED, one_directional=False).select("item")


@query(_with(BRANDS) + f" SELECT item FROM i ORDER BY 0.01 * n + {_gum('em', 'item')} DESC LIMIT 8")
def em_topc(spark: SparkSession, d: str) -> DataFrame:
    return exp_mech_topc(exact.item_supports(workload(spark, d, BRANDS).df), "n", 8, 1, 0.08, ["item"], SEED, one_directional=True).select("item")


# Preprocessing

_LENGTHS = f""", h AS (SELECT tid, least(count(*), 30) AS len FROM t GROUP BY tid),
z AS (SELECT r.len::INTEGER AS len, (SELECT count(*) FROM h WHERE h.len = r.len) + floor(-ln({sql_uniform(SEED, "'length1'", 'r.len::VARCHAR')}) * 20.0) - floor(-ln({sql_uniform(SEED, "'length2'", 'r.len::VARCHAR')}) * 20.0) AS noisy FROM range(1, 31) AS r(len))"""


@query(_with(BRANDS) + _LENGTHS + " SELECT len, noisy::DOUBLE AS noisy FROM z")
def noisy_length_histogram(spark: SparkSession, d: str) -> DataFrame:
    return preprocess.noisy_length_histogram(workload(spark, d, BRANDS).df, 0.05, 30, RND).select("len", "noisy")


@query(_with(BRANDS) + _LENGTHS + " SELECT min(len)::BIGINT AS l FROM (SELECT len, sum(noisy) OVER (ORDER BY len) AS below, sum(noisy) OVER () AS total FROM z) WHERE below >= 0.85 * total")
def choose_length(spark: SparkSession, d: str) -> DataFrame:
    return preprocess.choose_length(workload(spark, d, BRANDS).df, 0.05, 30, RND)


_CUT = f", k AS (SELECT tid, item, row_number() OVER (PARTITION BY tid ORDER BY md5('{SEED}|truncate|' || tid || '|' || item), item) AS p FROM t), cut AS (SELECT tid, item FROM k WHERE p <= 3)"


@query(_with(BRANDS) + _CUT + " SELECT tid, string_agg(item, '|' ORDER BY item) AS itemset FROM cut GROUP BY tid")
def truncate_transactions(spark: SparkSession, d: str) -> DataFrame:
    return preprocess.truncate(workload(spark, d, BRANDS).df, 3, SEED).select("tid", F.array_join("items", "|").alias("itemset"))


@query(f"SELECT size::INTEGER AS size FROM ({_best_by_size_sql(BRANDS, 4)}) ORDER BY -0.1 * abs(best - 489) + {_gum('size', 'size::VARCHAR')} DESC LIMIT 1")
def choose_size(spark: SparkSession, d: str) -> DataFrame:
    tx = workload(spark, d, BRANDS).df
    supports = exact.item_supports(tx).persist()
    best = exact.best_supports(tx, supports, 4)
    supports.unpersist()
    y = spark.createDataFrame([(i, float(n)) for i, n in enumerate(best, 1)], "i int, y double")
    return preprocess.choose_size(y, 489, 0.2, RND).select(F.col("i").alias("size"))


@query(_with("doc_words") + f""", c AS (SELECT n, count(*) AS items, min(r) + 1 AS first FROM i GROUP BY n),
w AS (SELECT first, items FROM c ORDER BY -0.05 * abs(n - 400) + ln(items) + {_gum('count', 'n::VARCHAR')} DESC LIMIT 1)
SELECT (first + least(floor({sql_uniform(SEED, "'count-place'")} * items), items - 1))::BIGINT AS lam FROM w""")
def choose_count(spark: SparkSession, d: str) -> DataFrame:
    supports = exact.item_supports(workload(spark, d, "doc_words").df)
    return preprocess.choose_count(supports, 400, 0.1, RND).select(_long("lam").alias("lam"))


@query(_with(BRANDS) + f" SELECT item FROM i ORDER BY n + {_lap('items', 'item', 60.0)} DESC LIMIT 10")
def items_by_laplace(spark: SparkSession, d: str) -> DataFrame:
    return preprocess.items_by_laplace(exact.item_supports(workload(spark, d, BRANDS).df), 6, 10, 0.1, RND)


@query(_with("doc_words") + f" SELECT item FROM i ORDER BY 0.02 * n + {_gum('items', 'item')} DESC LIMIT 10")
def items_by_draws(spark: SparkSession, d: str) -> DataFrame:
    return preprocess.items_by_draws(exact.item_supports(workload(spark, d, "doc_words").df), 10, 0.2, RND)


@query("""SELECT k::BIGINT AS k, m::BIGINT AS m, (m + ceil(greatest(0, k - (2**m - 1)) / (2**(m-1) - 1)))::BIGINT AS sharing, (m + greatest(0, k - (2**m - 1)))::BIGINT AS alone, (m + ceil(greatest(0, k - (2**m - 1)) / 2**(m-1)) * m)::BIGINT AS apart,
 floor(((m + ceil(greatest(0, k - (2**m - 1)) / (2**(m-1) - 1))) + (m + greatest(0, k - (2**m - 1))) + (m + ceil(greatest(0, k - (2**m - 1)) / 2**(m-1)) * m)) / 3 + 0.5)::BIGINT AS planned
 FROM (VALUES (50), (100), (150)) AS a(k), (VALUES (2), (3), (4), (5), (6), (7)) AS b(m) WHERE 2**m - 1 <= k""")
def planned_extensions(spark: SparkSession, d: str) -> DataFrame:
    rows = [(k, m, *extension_cases(k, m), estimate_extensions(k, m)) for k in (50, 100, 150) for m in range(2, 8) if 2**m - 1 <= k]
    return spark.createDataFrame(rows, "k long, m long, sharing long, alone long, apart long, planned long")


@query("""SELECT o_orderpriority AS part, step, round(share * 2.0 * n / total, 6) AS epsilon FROM (SELECT o_orderpriority, count(*)::DOUBLE AS n, sum(count(*)) OVER ()::DOUBLE AS total FROM orders WHERE o_orderpriority IS NOT NULL GROUP BY o_orderpriority),
 (VALUES ('length', 0.05::DOUBLE), ('size', 0.05), ('count', 0.05), ('items', 0.25), ('threshold', 0.0625), ('selection', 0.1875), ('release', 0.35)) AS v(step, share)""")
def budget_split(spark: SparkSession, d: str) -> DataFrame:
    """A budget shared among the orders of each priority by their number, and each share among the steps."""
    counts = read_table(spark, d, "orders").filter("o_orderpriority IS NOT NULL").groupBy(F.col("o_orderpriority").alias("part")).count().collect()
    total, ledger = sum(r["count"] for r in counts), Ledger(2.0)
    for r in counts:
        for step, eps in split_budget(2.0 * r["count"] / total).items():
            ledger.spend(step, eps, "", parent=r["part"])
    return ledger.frame(spark).select(F.col("parent").alias("part"), "step", F.round("epsilon", 6).alias("epsilon"))


# Search

_HIDDEN = f"(403 + {sql_laplace(sql_uniform(SEED, chr(39) + 'threshold' + chr(39)), 2.0)})"


@query(f"SELECT round({_HIDDEN}, 6) AS threshold")
def threshold_of_toy(spark: SparkSession, d: str) -> DataFrame:
    """Shown for the fixed test seed only; a release never has it as a column."""
    s = SequenceMechanism(403, 0.5, 1.0, 10, Draws(SEED, "laplace"))
    return spark.createDataFrame([(round(s._threshold(), 6),)], "threshold double")


@query(_with(BRANDS) + f""", s AS (SELECT t.tid, i.r FROM t JOIN i USING (item)), e AS (SELECT b.r, count(*) AS n FROM s AS a JOIN s AS b ON a.tid = b.tid AND a.r = 0 AND b.r > 0 GROUP BY b.r),
race AS (SELECT r::VARCHAR AS answer, 0.1 * n + {sql_gumbel(sql_uniform(SEED, "'sem'", "'0'", 'r::VARCHAR'))} AS x FROM e UNION ALL SELECT 'none', 0.1 * {_HIDDEN} + {sql_gumbel(sql_uniform(SEED, "'sem'", "'0'", "'none'"))})
SELECT answer FROM race ORDER BY x DESC LIMIT 1""")
def one_selection(spark: SparkSession, d: str) -> DataFrame:
    p = _patterns(workload(spark, d, BRANDS), 25)
    s = SequenceMechanism(403, 0.5, 1.0, 10, Draws(SEED, "laplace"))
    pick = s.select(list(range(1, p.n)), p.children([1])[0][1:])
    return spark.createDataFrame([("none" if pick is None else str(pick),)], "answer string")


def _pairs_sql(race: str, wanted: int) -> str:
    return _with(BRANDS) + f", s AS (SELECT t.tid, i.r, i.item FROM t JOIN i USING (item)), p AS (SELECT a.r AS x, b.r AS y, least(a.item, b.item) || '|' || greatest(a.item, b.item) AS itemset, count(*) AS n FROM s AS a JOIN s AS b ON a.tid = b.tid AND a.r < b.r GROUP BY ALL) SELECT itemset FROM p ORDER BY {race} DESC LIMIT {wanted}"


_PU = sql_uniform(SEED, "'pairs'", "x::VARCHAR", "y::VARCHAR")


@query(_pairs_sql(f"n + {sql_laplace(_PU, 15 / 0.5)}", 25))
def pairs_by_laplace(spark: SparkSession, d: str) -> DataFrame:
    p = _patterns(workload(spark, d, BRANDS), 25)
    found = search.pair_search(p, 50, 6, 0.5, SEED)
    return spark.createDataFrame([(_text(p, s),) for s in found.candidates if s.bit_count() == 2], "itemset string")


@query(_pairs_sql(f"0.02 * n + {sql_gumbel(_PU)}", 25))
def pairs_by_draws(spark: SparkSession, d: str) -> DataFrame:
    p = _patterns(workload(spark, d, BRANDS), 25)
    found = search.pair_search(p, 50, 8, 0.5, SEED)
    return spark.createDataFrame([(_text(p, s),) for s in found.candidates if s.bit_count() == 2], "itemset string")


def _search(spark: SparkSession, d: str, kind: str, use_known: bool = True) -> DataFrame:
    from shroudset.operators.selection import selector

    p = _patterns(workload(spark, d, "doc_words"), 16)
    truth = exact.topk_of(p, 50)
    planned = estimate_extensions(50, 4)
    select = selector(kind, truth.tau, 1.0, 3.0, planned, p.n, Draws(SEED, "laplace"))
    found = search.maximal_search(p, 4, select, use_known)
    sets = sorted(found.candidates)
    rows = [(_text(p, s), s.bit_count(), s in found.bases, select.account.paid) for s in sets]
    return spark.createDataFrame(rows, "itemset string, size int, is_base boolean, paid int")


@query()
def maximal_search_doc_words(spark: SparkSession, d: str) -> DataFrame:
    return _search(spark, d, "sequence")


@query()
def ablation_noisy_branches(spark: SparkSession, d: str) -> DataFrame:
    return _search(spark, d, "branches")


@query()
def ablation_best_then_test(spark: SparkSession, d: str) -> DataFrame:
    return _search(spark, d, "best_then_test")


@query()
def ablation_paying_dummy(spark: SparkSession, d: str) -> DataFrame:
    return _search(spark, d, "paying_dummy")


@query()
def ablation_without_known_subsets(spark: SparkSession, d: str) -> DataFrame:
    return _search(spark, d, "sequence", False)


@query(_with("doc_words") + _levels(50) + ", cut AS (SELECT min(n) AS tau FROM best) SELECT itemset, n FROM (SELECT n, (SELECT string_agg(item, '|' ORDER BY item) FROM one WHERE r IN (r1, r2, r3, r4)) AS itemset FROM every, cut WHERE n >= tau AND r1 < 16 AND r2 < 16 AND r3 < 16 AND r4 < 16)")
def search_noise_off_doc_words(spark: SparkSession, d: str) -> DataFrame:
    """Frequent sets of up to four words that the search finds without noise among the sixteen most frequent."""
    tx = workload(spark, d, "doc_words")
    tau_ = exact.exact_topk(tx.df, 50).tau
    p = _patterns(tx, 16)
    found = search.maximal_search(p, 4, SequenceMechanism(tau_, 0, 0, 0, Draws(0, "off")))
    sets = sorted(found.candidates)
    rows = [(_text(p, s), int(n)) for s, n in zip(sets, p.supports(sets), strict=True) if n >= tau_]
    return spark.createDataFrame(rows, "itemset string, n long")


# Release

#: Two bases over the six most frequent brands, as masks of ranks.
_BASES = [0b000111, 0b111100]
_BINS = """, m AS (SELECT tid, sum(1::BIGINT << r)::BIGINT AS mask FROM t JOIN i USING (item) WHERE r < 6 GROUP BY tid),
b AS (SELECT 0::INTEGER AS basis, range AS bin FROM range(1, 8) UNION ALL SELECT 1, range FROM range(1, 16)),
c AS (SELECT 0 AS basis, mask & 7 AS bin, count(*) AS n FROM m GROUP BY ALL UNION ALL SELECT 1, mask >> 2, count(*) FROM m GROUP BY ALL),
bins AS (SELECT b.basis, b.bin::BIGINT AS bin, coalesce(c.n, 0) AS n FROM b LEFT JOIN c ON b.basis = c.basis AND b.bin = c.bin)"""
_NOISY = f", noisy AS (SELECT basis, bin, n + {sql_laplace(sql_uniform(SEED, chr(39) + 'bins' + chr(39), 'basis::VARCHAR', 'bin::VARCHAR'), 2 / 0.35)} AS v FROM bins)"


def _bins(spark: SparkSession, d: str) -> tuple[DataFrame, Patterns]:
    p = _patterns(workload(spark, d, BRANDS), 6)
    return filtering.basis_bins(p.df, _BASES, p.n), p


@query(_with(BRANDS) + _BINS + " SELECT basis, bin, n FROM bins")
def bins(spark: SparkSession, d: str) -> DataFrame:
    return _bins(spark, d)[0]


@query(_with(BRANDS) + _BINS + _NOISY + " SELECT basis, bin, round(v, 6) AS noisy FROM noisy")
def noisy_bins(spark: SparkSession, d: str) -> DataFrame:
    return filtering.noisy_bins(_bins(spark, d)[0], 2, 0.35, RND).select("basis", "bin", F.round("noisy", 6).alias("noisy"))


@query(_with(BRANDS) + _BINS + " SELECT x.basis, x.bin, sum(y.n)::BIGINT AS support, count(*) AS n_bins FROM bins AS x JOIN bins AS y ON x.basis = y.basis AND y.bin & x.bin = x.bin GROUP BY x.basis, x.bin")
def bottom_up_supports(spark: SparkSession, d: str) -> DataFrame:
    b, _ = _bins(spark, d)
    return filtering.supports_from_bins(b, b.select("basis", "bin"), "n")


def _sets_of_bases() -> list[int]:
    from shroudset.functions.masks import subsets

    return sorted({s for b in _BASES for s in subsets(b)})


_AVERAGE = """, sums AS (SELECT x.basis, x.bin, CASE WHEN x.basis = 0 THEN x.bin ELSE x.bin << 2 END AS mask, sum(y.v) AS f, bit_count(x.bin) - CASE WHEN x.basis = 0 THEN 3 ELSE 4 END AS e FROM noisy AS x JOIN noisy AS y ON x.basis = y.basis AND y.bin & x.bin = x.bin GROUP BY ALL),
est AS (SELECT mask, sum(f * 2.0**e) / sum(2.0**e) AS support, round(2 * 4 / (0.35 * 0.35) / sum(2.0**e), 6) AS variance FROM sums GROUP BY mask)"""


def _estimates(spark: SparkSession, d: str) -> list[filtering.Estimate]:
    b, p = _bins(spark, d)
    rows = filtering.noisy_bins(b, 2, 0.35, RND).collect()
    return filtering.estimates({(r["basis"], r["bin"]): r["noisy"] for r in rows}, _BASES, _sets_of_bases(), 2, 0.35)


@query(_with(BRANDS) + _BINS + _NOISY + _AVERAGE + " SELECT mask::BIGINT AS mask, round(support, 4) AS support, variance FROM est")
def averaged_supports(spark: SparkSession, d: str) -> DataFrame:
    return spark.createDataFrame([(e.mask, round(float(e.support), 4), round(float(e.variance), 6)) for e in _estimates(spark, d)], "mask long, support double, variance double")


@query(_with(BRANDS) + _BINS + _NOISY + _AVERAGE + " SELECT mask::BIGINT AS mask, row_number() OVER (ORDER BY support DESC) AS place FROM est QUALIFY place <= 10")
def final_topk(spark: SparkSession, d: str) -> DataFrame:
    top = filtering.select_topk(_estimates(spark, d), 10)
    return spark.createDataFrame([(e.mask, n) for n, e in enumerate(top, 1)], "mask long, place long")


@query(_brand_sets(4) + """, c AS (SELECT q.part, sum(2.0 ** (bit_count(q.part) - bit_count(b.part))) AS p FROM q JOIN b ON (b.part & q.part) = q.part GROUP BY q.part)
SELECT (SELECT string_agg(item, '|' ORDER BY item) FROM i WHERE r < 4) AS basis, round(2.0 * (SELECT count(*) FROM b) ** 2 * sum(1 / p), 6)::DOUBLE AS before, round(2.0 * sum(2.0 ** (4 - bit_count(part))), 6)::DOUBLE AS after FROM c""")
def merge_toy(spark: SparkSession, d: str) -> DataFrame:
    """Bases over four brands: with most pairs frequent, one basis of all of them has the least error."""
    found, p = _brand_search(spark, d, 4)
    sets = sorted(found.candidates)
    rows = filtering.as_rows(sets, p.n)
    merged = filtering.combine_bases(found.bases, sets, p.n)
    value = [round(filtering.objective(sum(filtering.precision(b, rows) for b in bases), len(bases)), 6) for bases in (found.bases, merged)]
    return spark.createDataFrame([(_text(p, merged[0]), *value)], "basis string, before double, after double")


# End to end and baselines


def _frame(spark: SparkSession, result: object) -> DataFrame:
    return result.frame(spark).withColumn("items", F.array_join("items", "|"))


def _mine(w: str, k: int, eps: float, cfg: MinerConfig | None = None) -> Query:
    return lambda spark, d: _frame(spark, mine_topk(workload(spark, d, w), k, eps, SEED, cfg))


for _w in ("doc_words", "order_brands", "order_attrs", "cust_brands"):
    query(name=f"mine_topk_{_w}")(_mine(_w, 50, 4.0))
query(name="mine_topk_truncated_threshold")(_mine("doc_words", 50, 4.0, MinerConfig(threshold_on="truncated", count_on="original")))


@query(_with(BRANDS) + _levels(50) + " SELECT itemset, n::DOUBLE AS noisy_support FROM named")
def mine_topk_noise_off(spark: SparkSession, d: str) -> DataFrame:
    """With no noise, whole transactions and the true threshold the release is the exact result."""
    tx = workload(spark, d, BRANDS)
    p = _patterns(tx, 25)
    tau_ = exact.topk_of(p, 50).tau
    found = search.maximal_search(p, 5, SequenceMechanism(tau_, 0, 0, 0, Draws(0, "off")))
    from shroudset.plans.pipeline import release

    top, _, _ = release(None, p, found, 50, 1.0, Randomness(0, "off"), MinerConfig(noise="off"))
    return spark.createDataFrame([(_text(p, e.mask), float(round(e.support, 6))) for e in top], "itemset string, noisy_support double")


_SETS1 = _with(BRANDS) + ", e AS (SELECT item AS itemset, n FROM i)"
_SETS2 = _with(BRANDS) + f", {_PAIRS}, e AS (SELECT itemset, n FROM p)"


def _direct(kind: str, size: int) -> None:
    scale = {1: 6, 2: 15}[size] / 2.0
    head = _SETS1 if size == 1 else _SETS2
    if kind == "laplace":
        sql = head + f" SELECT itemset, round(n + {_lap('direct', 'itemset', scale)}, 6) AS noisy FROM e ORDER BY 2 DESC LIMIT 10"
    else:
        sql = head + f" SELECT itemset FROM e ORDER BY 0.1 * n + {_gum('direct', 'itemset')} DESC LIMIT 10"

    def run(spark: SparkSession, d: str) -> DataFrame:
        tx = workload(spark, d, BRANDS)
        if kind == "laplace":
            return baselines.direct_laplace(tx.df, tx.universe, 10, size, 2.0, 6, RND)
        return baselines.direct_exponential(tx.df, tx.universe, 10, size, 1.0, RND)

    query(sql, f"direct_{kind}_{size}")(run)


for _kind in ("laplace", "exponential"):
    for _size in (1, 2):
        _direct(_kind, _size)


@query()
def truncated_levelwise(spark: SparkSession, d: str) -> DataFrame:
    return _frame(spark, baselines.truncated_levelwise(prepare(workload(spark, d, BRANDS)), 50, 4.0, SEED))


@query()
def clique_basis(spark: SparkSession, d: str) -> DataFrame:
    return _frame(spark, baselines.clique_basis(prepare(workload(spark, d, BRANDS)), 50, 4.0, SEED))


@query()
def clique_basis_few_items(spark: SparkSession, d: str) -> DataFrame:
    return _frame(spark, baselines.clique_basis(prepare(workload(spark, d, "doc_words")), 50, 8.0, SEED))


@query()
def sample_pruned(spark: SparkSession, d: str) -> DataFrame:
    return _frame(spark, baselines.sample_pruned(prepare(workload(spark, d, BRANDS)), 50, 4.0, SEED))


def _cut_sets(w: str) -> str:
    """sets: all sets of up to four items whose support among transactions cut at their 85 % length reaches the true threshold."""
    joins = ["cs AS a", "JOIN cs AS b ON a.tid = b.tid AND a.item < b.item", "JOIN cs AS c ON a.tid = c.tid AND b.item < c.item", "JOIN cs AS e ON a.tid = e.tid AND c.item < e.item"]
    parts = []
    for size, names in enumerate(("a", "ab", "abc", "abce"), 1):
        key = " || '|' || ".join(f"{x}.item" for x in names)
        parts.append(f"SELECT {key} AS itemset, {size} AS size, count(*) AS n FROM {' '.join(joins[:size])} GROUP BY 1 HAVING count(*) >= (SELECT tau FROM bar_)")
    return _with(w) + _levels(50) + f""", l AS (SELECT min(len) AS l FROM (SELECT len, sum(n) OVER (ORDER BY len) AS below, sum(n) OVER () AS total FROM (SELECT len, count(*) AS n FROM (SELECT tid, count(*) AS len FROM t GROUP BY tid) GROUP BY len)) WHERE below >= 0.85 * total),
k AS (SELECT tid, item, row_number() OVER (PARTITION BY tid ORDER BY md5('{SEED}|truncate|' || tid || '|' || item), item) AS p FROM t), cut AS (SELECT tid, item FROM k, l WHERE p <= l.l), bar_ AS (SELECT min(n) AS tau FROM best),
cs AS (SELECT tid, item FROM cut WHERE item IN (SELECT item FROM cut GROUP BY item HAVING count(*) >= (SELECT tau FROM bar_))), sets AS ({' UNION ALL '.join(parts)})"""


def _sets(spark: SparkSession, result: object) -> DataFrame:
    return _frame(spark, result).select(F.col("items").alias("itemset"), "noisy_support")


for _w in (BRANDS, "doc_words"):

    @query(_cut_sets(_w) + " SELECT itemset, n::DOUBLE AS noisy_support FROM sets", f"truncated_levelwise_noise_off_{_w}")
    def _levelwise(spark: SparkSession, d: str, w: str = _w) -> DataFrame:
        """Without noise the level-wise baseline gives all sets that reach the threshold on cut transactions."""
        return _sets(spark, baselines.truncated_levelwise(prepare(workload(spark, d, w)), 50, 1.0, SEED, "off"))

    @query(_with(_w) + _levels(50) + " SELECT itemset, n::DOUBLE AS noisy_support FROM named", f"clique_basis_noise_off_{_w}")
    def _cliques(spark: SparkSession, d: str, w: str = _w) -> DataFrame:
        """Without noise the cliques hold all of the most frequent sets."""
        return _sets(spark, baselines.clique_basis(prepare(workload(spark, d, w)), 50, 1.0, SEED, "off"))


@query(_cut_sets("doc_words") + " SELECT itemset, n::DOUBLE AS noisy_support FROM sets")
def mine_topk_end_to_end_noise_off(spark: SparkSession, d: str) -> DataFrame:
    """Every step of the release without noise: what reaches the threshold on cut transactions."""
    return _sets(spark, mine_topk(workload(spark, d, "doc_words"), 50, 1.0, SEED, MinerConfig(noise="off")))


@query()
def experiment_accuracy(spark: SparkSession, d: str) -> DataFrame:
    """Measures of every method on one workload, k and budget."""
    return experiments.accuracy(spark, d, ["order_brands"], [50], [0.4], [1])


def _three() -> dict[str, experiments.Method]:
    return {m: experiments.METHODS[m] for m in ("miner", "clique_basis", "sample_pruned")}


@query()
def experiment_sizes(spark: SparkSession, d: str) -> DataFrame:
    """F-score and errors of the three compared methods as k grows, short baskets."""
    return experiments.accuracy(spark, d, ["order_brands"], list(experiments.SIZES), [0.4], [1], _three())


@query()
def experiment_budgets(spark: SparkSession, d: str) -> DataFrame:
    """The same as the budget grows, long texts with few frequent items."""
    return experiments.accuracy(spark, d, ["doc_words"], [50], [0.1, 0.4, 1.0], [1], _three())


@query()
def experiment_ablation(spark: SparkSession, d: str) -> DataFrame:
    """The miner without one of its parts at a time."""
    return experiments.ablation(spark, d, "doc_words", 50, [4.0], [1])


@query()
def experiment_convergence(spark: SparkSession, d: str) -> DataFrame:
    """The miner at budgets at which the exact result is expected."""
    return experiments.convergence(spark, d, "order_brands", [50], [1])


# Measures and surroundings

_MEASURES = "VALUES ('a', 95.0::DOUBLE, 100::BIGINT), ('b', 92.0, 90), ('a|b', 70.0, 60), ('c', 30.0, 20)"


@query(_with(BRANDS) + f""", e AS (SELECT item AS itemset, n, n + {_lap('laplace', 'item', 6 / 0.01)} AS estimate FROM i), r AS (SELECT * FROM e ORDER BY estimate DESC, itemset LIMIT 10), top AS (SELECT item AS itemset, n FROM i WHERE r < 10)
SELECT round(count(top.itemset) / 10.0, 6)::DOUBLE AS f_score, round(least(sum(CASE WHEN r.n >= (SELECT min(n) FROM top) THEN 1 ELSE 0 END), 10) / 10.0, 6)::DOUBLE AS f_score_ties,
 round(sum(abs(estimate - r.n) / greatest(r.n, 0.005::DOUBLE * (SELECT count(DISTINCT tid) FROM t))) / 10, 6) AS avg_relative_error, round(sum(r.n) / (SELECT sum(n) FROM top), 6)::DOUBLE AS support_ratio FROM r LEFT JOIN top USING (itemset)""")
def accuracy_measures(spark: SparkSession, d: str) -> DataFrame:
    """Measures of the ten brands of largest noisy support."""
    tx = workload(spark, d, BRANDS).df
    supports = exact.item_supports(tx).withColumnRenamed("item", "itemset").persist()
    noisy = laplace(supports, "n", 6, 0.01, ["itemset"], SEED, out="estimate")
    released = noisy.orderBy(F.desc("estimate"), "itemset").limit(10)
    truth = supports.orderBy(F.desc("n"), "itemset").limit(10)
    return metrics.scores_frame(released, truth, 10, tx.count())


@query(_with(BRANDS) + _BINS + " SELECT x.basis, x.bin, count(*) AS n_bins, round(2.0 * 2 * 2 / (0.35 * 0.35) * count(*), 6)::DOUBLE AS variance FROM bins AS x JOIN bins AS y ON x.basis = y.basis AND y.bin & x.bin = x.bin GROUP BY x.basis, x.bin")
def error_variance(spark: SparkSession, d: str) -> DataFrame:
    """Variance of the support of each set, by the bins that are summed up for it."""
    b, _ = _bins(spark, d)
    rows = filtering.supports_from_bins(b, b.select("basis", "bin"), "n").collect()
    return spark.createDataFrame([(r["basis"], r["bin"], r["n_bins"], round(metrics.error_variance(len(_BASES), 0.35, r["n_bins"]), 6)) for r in rows], "basis int, bin long, n_bins long, variance double")


@query("SELECT o_orderkey FROM orders WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey)")
def orders_without_lines(spark: SparkSession, d: str) -> DataFrame:
    return read_table(spark, d, "orders").join(read_table(spark, d, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey"), "left_anti").select("o_orderkey")


@query(f"SELECT lang, source, count(*) AS docs, round(avg(n), 4) AS mean_items FROM (SELECT tid, count(*) AS n FROM ({SQL['doc_words']}) GROUP BY tid) JOIN documents ON doc_id::VARCHAR = tid GROUP BY CUBE (lang, source)")
def profile_cube(spark: SparkSession, d: str) -> DataFrame:
    tx = workload(spark, d, "doc_words", public=False).df
    docs = read_table(spark, d, "documents").select(F.col("doc_id").cast("string").alias("tid"), "lang", "source")
    return tx.join(docs, "tid").cube("lang", "source").agg(F.count("*").alias("docs"), F.round(F.avg(F.size("items")), 4).alias("mean_items"))


_ROLLED = (BRANDS, "user_event_hours")


def _f_sql(w: str) -> str:
    """F-scores of noisy item supports of a workload for two k."""
    e = f"SELECT item, row_number() OVER (ORDER BY n DESC, item) AS a, row_number() OVER (ORDER BY n + {_lap('laplace', 'item', 6 / 0.01)} DESC, item) AS b FROM (SELECT item, count(*) AS n FROM ({sql_transactions(w)}) GROUP BY item)"
    return f"SELECT '{w}' AS workload, k, sum(CASE WHEN a <= k AND b <= k THEN 1 ELSE 0 END) / k::DOUBLE AS f FROM ({e}), (VALUES (5), (10)) AS v(k) GROUP BY k"


@query(f"SELECT workload, k, count(*) AS runs, round(avg(f), 6) AS mean_f FROM ({' UNION ALL '.join(_f_sql(w) for w in _ROLLED)}) GROUP BY ROLLUP (workload, k)")
def metrics_rollup(spark: SparkSession, d: str) -> DataFrame:
    """F-scores of noisy item supports, by workload and k."""
    rows = None
    for w in _ROLLED:
        noisy = laplace(exact.item_supports(workload(spark, d, w).df), "n", 6, 0.01, ["item"], SEED)
        ranked = noisy.select(*[F.row_number().over(W.orderBy(F.desc(c), "item")).alias(x) for c, x in (("n", "a"), ("noisy", "b"))])
        f = ranked.agg(*[(F.sum(F.when((F.col("a") <= k) & (F.col("b") <= k), 1).otherwise(0)) / k).alias(f"f{k}") for k in (5, 10)])
        some = f.select(F.lit(w).alias("workload"), F.expr("stack(2, 5, f5, 10, f10) AS (k, f)"))
        rows = some if rows is None else rows.union(some)
    return rows.rollup("workload", "k").agg(F.count("*").alias("runs"), F.round(F.avg("f"), 6).alias("mean_f"))


@query(_with(BRANDS) + f", {_PAIRS}, o AS (SELECT itemset, n, row_number() OVER (ORDER BY n DESC, itemset) AS place FROM p) SELECT place, itemset, n, lag(n) OVER (ORDER BY place) - n AS gap FROM o WHERE place <= 60")
def support_gaps(spark: SparkSession, d: str) -> DataFrame:
    tx = workload(spark, d, BRANDS)
    top = baselines.all_sets(tx.df, tx.universe, 2).filter("n > 0").orderBy(F.desc("n"), "itemset").limit(60)
    ranked = top.withColumn("place", F.row_number().over(W.orderBy(F.desc("n"), "itemset")))
    return ranked.select(_long("place").alias("place"), "itemset", "n", (F.lag("n").over(W.orderBy("place")) - F.col("n")).alias("gap"))


@query("SELECT event_type, count(*) AS n, sum(json_extract_string(props, '$.k')::BIGINT)::BIGINT AS total FROM events GROUP BY event_type")
def event_props(spark: SparkSession, d: str) -> DataFrame:
    e = read_table(spark, d, "events").select("event_type", F.get_json_object("props", "$.k").cast("bigint").alias("k"))
    return e.groupBy("event_type").agg(F.count("*").alias("n"), F.sum("k").alias("total"))


@query(f"WITH r AS (SELECT itemset FROM ({_MEASURES}) AS v(itemset, e, n)), t AS (SELECT itemset FROM (VALUES ('a'), ('b'), ('a|b'), ('d')) AS v(itemset)) SELECT 'both' AS part, itemset FROM (SELECT * FROM r INTERSECT SELECT * FROM t) UNION ALL SELECT 'extra', itemset FROM (SELECT * FROM r EXCEPT SELECT * FROM t) UNION ALL SELECT 'missed', itemset FROM (SELECT * FROM t EXCEPT SELECT * FROM r)")
def released_against_truth(spark: SparkSession, d: str) -> DataFrame:
    r, t = (spark.createDataFrame([(x,) for x in s], "itemset string") for s in (("a", "b", "a|b", "c"), ("a", "b", "a|b", "d")))
    parts = (("both", r.intersect(t)), ("extra", r.exceptAll(t)), ("missed", t.exceptAll(r)))
    out = None
    for name, p in parts:
        p = p.select(F.lit(name).alias("part"), "itemset")
        out = p if out is None else out.union(p)
    return out


@query(f"SELECT quality, toxic, item, count(*) AS n FROM ({sql_transactions('doc_words')}) JOIN labels ON tid = doc_id::VARCHAR GROUP BY quality, toxic, item")
def labelled_doc_items(spark: SparkSession, d: str) -> DataFrame:
    labels = read_table(spark, d, "labels").select(F.col("doc_id").cast("string").alias("tid"), "quality", "toxic")
    return workload(spark, d, "doc_words").df.join(labels, "tid").select("quality", "toxic", F.explode("items").alias("item")).groupBy("quality", "toxic", "item").agg(F.count("*").alias("n"))


def entry(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Flagship: private release over the words of documents."""
    return _frame(spark, mine_topk(workload(spark, sf_dir, "doc_words"), 50, 4.0, SEED))
