"""The registered queries: each method, measure and workload on the given tables, with its SQL.

They draw by md5, so that another engine gives the same rows. Settings follow FIXTURES.md.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import oracles as sql
from .api import SampleKeeper
from .functions.blocks import spread
from .operators import changes, estimate, refresh, seeding
from .operators.logging_phase import biased_log, candidate_counts, candidate_log, candidate_positions, epoch_of, full_log, ignored
from .oracles import SEED
from .plans import checks, cost, geomfile, precompute, workloads
from .sources import feeds
from .sources.store import work_dir
from .streaming.online import candidate_rate, session_rate, sliding_rate

ALGO = "md5"
QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}

ORDERS, EVENTS, LINES = (500, 1000, 1000), (500, 2000, 1000), (600, 600, 600)  # size, base rows, period
LINE_ORDER = ["l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate"]


def query(oracle: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if oracle is not None:
            ORACLES[f.__name__] = oracle
        return f

    return add


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return feeds.open_feed(spark, f"{sf_dir}/{name}.parquet")


def orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    return feeds.by_key(table(spark, sf_dir, "orders"), F.col("o_orderkey"))


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return feeds.by_key(table(spark, sf_dir, "events"), F.col("event_id"))


def lineitem(spark: SparkSession, sf_dir: str) -> DataFrame:
    return feeds.by_order(table(spark, sf_dir, "lineitem"), LINE_ORDER)


def line_count(spark: SparkSession, sf_dir: str) -> int:
    return table(spark, sf_dir, "lineitem").count()


def rounded(df: DataFrame, *columns: str, digits: int = 6) -> DataFrame:
    return df.withColumns({c: F.round(c, digits) for c in columns})


# ---- log phase


@query(f"WITH feed AS ({sql.FEEDS['orders']}) SELECT ((pos - 1001) // 1000 + 1)::INT AS epoch, pos, o_orderkey AS key, o_totalprice AS price FROM feed WHERE pos > 1000")
def q_full_log(spark, sf_dir):
    m, base, period = ORDERS
    return full_log(orders(spark, sf_dir), base, period).select("epoch", "pos", F.col("o_orderkey").alias("key"), F.col("o_totalprice").alias("price"))


@query(f"WITH {sql.log('orders', *ORDERS)} SELECT epoch, idx, pos, o_orderkey AS key, o_totalprice AS price FROM log")
def q_cand_log_orders(spark, sf_dir):
    m, base, period = ORDERS
    return candidate_log(orders(spark, sf_dir), m, base, SEED, period, ALGO).select("epoch", "idx", "pos", F.col("o_orderkey").alias("key"), F.col("o_totalprice").alias("price"))


@query(f"WITH {sql.log('lineitem', *LINES)} SELECT epoch, idx, pos, l_orderkey AS key, l_quantity FROM log")
def q_cand_log_lineitem(spark, sf_dir):
    m, base, period = LINES
    return candidate_log(lineitem(spark, sf_dir), m, base, SEED, period, ALGO).select("epoch", "idx", "pos", F.col("l_orderkey").alias("key"), "l_quantity")


@query(f"WITH {sql.log('events', *EVENTS)} SELECT epoch, idx, pos, event_id AS key, event_type FROM log")
def q_cand_log_events(spark, sf_dir):
    m, base, period = EVENTS
    return candidate_log(events(spark, sf_dir), m, base, SEED, period, ALGO).select("epoch", "idx", "pos", F.col("event_id").alias("key"), "event_type")


@query(f"WITH feed AS ({sql.FEEDS['events']}) SELECT pos, event_id FROM feed WHERE pos > 2000 AND {sql.u('bias', 'pos')} < 0.05::DOUBLE")
def q_cand_log_biased(spark, sf_dir):
    return biased_log(events(spark, sf_dir), EVENTS[1], 0.05, SEED, ALGO).select("pos", "event_id")


SIZES = [60, 600, 3000, 6000, 30000]


@query(f"""WITH n AS (SELECT count(*) AS n FROM lineitem), sizes(size) AS (VALUES {", ".join(f"({s}::BIGINT)" for s in SIZES)}),
rows AS (SELECT size, unnest(range(601, n + 1)) AS pos FROM sizes, n)
SELECT size, sum(({sql.u('acc', 'pos')} < size / pos)::INT)::BIGINT AS candidates, round(sum(least(1.0::DOUBLE, size::DOUBLE / pos)), 4) AS expected FROM rows GROUP BY size""")
def q_cand_log_many_sizes(spark, sf_dir):
    n = line_count(spark, sf_dir)
    counts = candidate_counts(feeds.positions(spark, 1, n), SIZES, LINES[1], SEED, ALGO).groupBy("size").agg(F.count(F.lit(1)).alias("candidates"))
    sizes = F.explode(F.array(*[F.lit(s) for s in SIZES])).alias("size")
    means = feeds.positions(spark, LINES[1] + 1, n).select("pos", sizes).groupBy("size").agg(F.round(F.sum(F.least(F.lit(1.0), F.col("size").cast("double") / F.col("pos"))), 4).alias("expected"))
    return means.join(counts, "size").select(F.col("size").cast("long").alias("size"), "candidates", "expected")


@query(f"""WITH {sql.log('orders', *ORDERS)}, every AS (SELECT pos, ((pos - 1001) // 1000 + 1)::INT AS epoch FROM feed WHERE pos > 1000)
SELECT epoch, count(*) AS ignored FROM every WHERE pos NOT IN (SELECT pos FROM log) GROUP BY epoch""")
def q_ignored_rows(spark, sf_dir):
    m, base, period = ORDERS
    feed = orders(spark, sf_dir).select("pos")
    left = ignored(full_log(feed, base, period), candidate_log(feed, m, base, SEED, period, ALGO))
    return left.groupBy("epoch").agg(F.count(F.lit(1)).alias("ignored"))


# ---- first samples


@query(f"WITH {sql.life('orders', 500)} {sql.owner('cands', 'pos, o_orderkey AS key', 'pos')}")
def q_seed_reservoir(spark, sf_dir):
    m, _, _ = ORDERS
    return seeding.seed_sample(orders(spark, sf_dir), m, SEED, ["o_orderkey"], algo=ALGO).withColumnRenamed("o_orderkey", "key")


@query(f"WITH feed AS ({sql.FEEDS['orders']}) SELECT row_number() OVER (ORDER BY {sql.u('init', 'pos')}, pos) AS slot, pos, o_orderkey AS key FROM feed QUALIFY slot <= 500")
def q_seed_bottom_k(spark, sf_dir):
    m, _, _ = ORDERS
    return seeding.seed_sample(orders(spark, sf_dir), m, SEED, ["o_orderkey"], "bottom_k", ALGO).withColumnRenamed("o_orderkey", "key")


# ---- immediate and naive refreshes

IMMEDIATE = f"WITH {sql.life('orders', 500)} {sql.owner('cands', 'pos, o_orderkey AS key', 'pos')}"


def _seeded(spark, sf_dir):
    m, base, _ = ORDERS
    feed = orders(spark, sf_dir)
    return feed, seeding.seed_reservoir(feed.where(F.col("pos") <= base), m, SEED, ["o_orderkey"], ALGO).withColumn("epoch", F.lit(0))


def _keyed(sample: DataFrame) -> DataFrame:
    return sample.select("slot", "pos", F.col("o_orderkey").alias("key"))


@query(IMMEDIATE)
def q_immediate_orders(spark, sf_dir):
    return _keyed(refresh.immediate(orders(spark, sf_dir), ORDERS[0], SEED, ["o_orderkey"], ALGO))


@query(IMMEDIATE)
def q_naive_full(spark, sf_dir):
    feed, sample = _seeded(spark, sf_dir)
    return _keyed(refresh.refresh_naive_full(sample, feed, ORDERS[0], ORDERS[1], SEED, ["o_orderkey"], ALGO))


@query(IMMEDIATE)
def q_naive_cand(spark, sf_dir):
    feed, sample = _seeded(spark, sf_dir)
    return _keyed(refresh.refresh_naive_cand(sample, candidate_log(feed, *ORDERS[:2], SEED, algo=ALGO), ["o_orderkey"]))


@query(f"WITH {sql.log('orders', *ORDERS)} SELECT epoch, count(*) AS candidates, count(DISTINCT slot) AS survivors, count(*) - count(DISTINCT slot) AS wasted FROM log GROUP BY epoch")
def q_overwritten(spark, sf_dir):
    m, base, period = ORDERS
    return refresh.overwritten(candidate_log(orders(spark, sf_dir), m, base, SEED, period, ALGO))


@query(f"WITH {sql.life('events', 500)} SELECT slot, pos, pos AS valid_from, lead(pos) OVER (PARTITION BY slot ORDER BY pos) - 1 AS valid_to FROM cands")
def q_occupancy(spark, sf_dir):
    return refresh.occupancy(seeding.candidates(events(spark, sf_dir).select("pos"), EVENTS[0], SEED, ALGO)).select("slot", "pos", "valid_from", "valid_to")


AS_OF = 6000


@query(f"WITH {sql.life(f'SELECT * FROM ({sql.FEEDS['events']}) WHERE pos <= {AS_OF}', 500)} {sql.owner('cands', 'pos, event_id', 'pos')}")
def q_asof_sample(spark, sf_dir):
    cands = seeding.candidates(events(spark, sf_dir).select("pos", "event_id"), EVENTS[0], SEED, ALGO)
    return refresh.as_of(refresh.occupancy(cands), AS_OF).select("slot", "pos", "event_id")


# ---- plans

ONE_LOG = f"WITH {sql.log('orders', 500, 1000, None)}"
THROWN = f"{ONE_LOG}, last AS (SELECT slot, max(idx) AS idx FROM log GROUP BY slot)"


def _order_log(spark, sf_dir, *payload):
    """The orders' candidates in one epoch. (A keeper reads its log from storage.)"""
    return candidate_log(orders(spark, sf_dir).select("pos", *payload), *ORDERS[:2], SEED, algo=ALGO)


def _order_counts(spark, sf_dir):
    log = _order_log(spark, sf_dir)
    return log.groupBy("epoch").agg(F.count(F.lit(1)).alias("n_cand"), F.min("g").alias("_g1"))


@query(f"{THROWN} SELECT slot, idx FROM last")
def q_array_unsorted(spark, sf_dir):
    return precompute.plan_array(_order_counts(spark, sf_dir), ORDERS[0], SEED, F.col("_g1") - 1, False, ALGO).select("slot", "idx")


@query(f"""{THROWN}, s AS (SELECT slot, row_number() OVER (ORDER BY slot) AS r FROM last), i AS (SELECT idx, row_number() OVER (ORDER BY idx) AS r FROM last)
SELECT slot, idx FROM s JOIN i USING (r)""")
def q_array_sorted(spark, sf_dir):
    return precompute.plan_array(_order_counts(spark, sf_dir), ORDERS[0], SEED, F.col("_g1") - 1, True, ALGO, block=64).select("slot", "idx")


CHAIN = f"WITH {sql.chain('SELECT 1 AS epoch, 1500 AS n_cand', '1000')} SELECT rank, idx FROM final"


@query(CHAIN)
def q_stack_plan(spark, sf_dir):
    return precompute.plan_stack(precompute.one_epoch(spark, 1500), 1000, SEED, ALGO, block=128).select("rank", "idx")


LATE = f"""SELECT 1 AS epoch, count(*) AS n_cand FROM orders, (SELECT count(*) AS n FROM orders)
WHERE o_orderkey + 1 > n // 4 AND {sql.u('acc', 'o_orderkey + 1')} < 1000 / (o_orderkey + 1)"""
LATE_CHAIN = f"WITH {sql.chain(LATE, '1000')} SELECT rank, idx FROM final"


def _late_counts(spark, sf_dir):
    """The candidates of a sample of 1,000 among the last three quarters of the orders, counted once."""
    feed = orders(spark, sf_dir)
    n = feed.count()
    log = feed.where((F.col("pos") > n // 4) & (seeding.uniform(SEED, "acc", "pos", algo=ALGO) < F.lit(1000) / F.col("pos")))
    return precompute.local(log.agg(F.count(F.lit(1)).alias("n_cand")).select(F.lit(1).alias("epoch"), "n_cand"))


@query(LATE_CHAIN)
def q_nomem_plan(spark, sf_dir):
    return precompute.plan_nomem(_late_counts(spark, sf_dir), 1000, SEED, ALGO, block=128).select("rank", "idx")


@query(LATE_CHAIN)
def q_nomem_early_stop(spark, sf_dir):
    return precompute.plan_nomem(_late_counts(spark, sf_dir), 1000, SEED, ALGO, block=128, early_stop=True).select("rank", "idx")


@query(f"WITH final AS (SELECT 1 AS epoch, 400 AS n_final), {sql.picks('1000')} SELECT rank, slot FROM picked")
def q_pick_slots(spark, sf_dir):
    quota = spark.range(1).select(F.lit(1).alias("epoch"), F.lit(400).cast("long").alias("quota"))
    return precompute.pick_slots(quota, 1000, SEED, ALGO, block=128).select("rank", "slot")


REFRESHED = f"WITH {sql.refreshed('orders', 500, 1000, 'o_orderkey')} SELECT slot, pos, epoch, key FROM sample"


def _refreshed(spark, sf_dir, plan):
    feed, sample = _seeded(spark, sf_dir)
    log = _order_log(spark, sf_dir, "o_orderkey")
    return refresh.refresh(sample, log, ORDERS[0], SEED, ["o_orderkey"], plan, ALGO).withColumnRenamed("o_orderkey", "key")


@query(REFRESHED)
def q_stack_refresh(spark, sf_dir):
    return _refreshed(spark, sf_dir, "stack")


@query(REFRESHED)
def q_nomem_refresh(spark, sf_dir):
    return _refreshed(spark, sf_dir, "nomem")


@query(REFRESHED)
def q_full_log_refresh(spark, sf_dir):
    feed, sample = _seeded(spark, sf_dir)
    return refresh.refresh_full_log(sample, feed, *ORDERS[:2], SEED, ["o_orderkey"], "nomem", ALGO).withColumnRenamed("o_orderkey", "key")


@query(f"""{THROWN}, s AS (SELECT slot, row_number() OVER (ORDER BY slot) AS r FROM last), i AS (SELECT idx, row_number() OVER (ORDER BY idx) AS r FROM last),
pairs AS (SELECT slot, idx FROM s JOIN i USING (r)),
base AS ({sql.owner('(SELECT * FROM cands WHERE pos <= 1000)', 'pos, 0 AS epoch, o_orderkey AS key', 'pos')}),
every AS (SELECT slot, pos, epoch, key FROM base UNION ALL SELECT p.slot, l.pos, 1, l.o_orderkey FROM pairs p JOIN log l USING (idx))
{sql.owner('every', 'pos, epoch, key', 'epoch')}""")
def q_array_refresh(spark, sf_dir):
    return _refreshed(spark, sf_dir, "array")


@query(f"WITH {sql.refreshed('orders', 500, 1000, 'o_orderkey', 1000)} SELECT slot, pos, epoch FROM sample")
def q_history_periodic(spark, sf_dir):
    m, base, period = ORDERS
    return refresh.history(orders(spark, sf_dir).select("pos"), m, base, period, SEED, "stack", ALGO)


TENTHS = """n AS (SELECT count(*) AS n, greatest(1, count(*) // 3) AS m FROM orders),
grid AS (SELECT m, sum((o_orderkey + 1 <= n * k // 10)::INT)::BIGINT AS c FROM n, range(0, 11) r(k), orders GROUP BY k, m)"""


def _tenths(spark, sf_dir, name="c"):
    """A sample of a third of the orders, and the orders up to each tenth of them as its candidates."""
    feed = orders(spark, sf_dir)
    n = feed.count()
    counts = feed.agg(*[F.count_if(F.col("pos") <= n * k // 10).alias(f"c{k}") for k in range(11)])
    return max(1, n // 3), counts.select(F.explode(F.array(*counts.columns)).alias(name))


PAPER_SIZE = 1_000_000


@query(f"""WITH {TENTHS}, e AS (SELECT c, m * (1 - pow(1 - 1 / m::DOUBLE, c)) AS x FROM grid)
SELECT c, round(x, 3) AS expected, CASE WHEN x < 4000 THEN 'stack' ELSE 'nomem' END AS choice FROM e""")
def q_hybrid_choice(spark, sf_dir):
    m, grid = _tenths(spark, sf_dir)
    final = precompute.expected_final(F.lit(m), F.col("c"))
    return grid.select("c", F.round(final, 3).alias("expected"), precompute.choice_column(F.lit(m), F.col("c")).alias("choice"))


# ---- updates and deletions


@query(f"""WITH {sql.refreshed('orders', 500, 1000, 'o_orderkey')},
updates AS (SELECT o_orderkey AS k, o_orderkey AS seq, 'X' AS s FROM orders WHERE o_orderkey % 11 = 0
  UNION ALL SELECT o_orderkey, 1000000000 + o_orderkey, 'Y' FROM orders WHERE o_orderkey % 22 = 0),
last AS (SELECT k, arg_max(s, seq) AS s FROM updates GROUP BY k)
SELECT key, coalesce(s, o_orderstatus) AS status FROM sample JOIN orders ON key = o_orderkey LEFT JOIN last ON key = k""")
def q_updates(spark, sf_dir):
    m, base, _ = ORDERS
    feed = orders(spark, sf_dir)
    payload = ["o_orderkey", "o_orderstatus"]
    sample = seeding.seed_reservoir(feed.where(F.col("pos") <= base), m, SEED, payload, ALGO).withColumn("epoch", F.lit(0))
    done = refresh.refresh(sample, _order_log(spark, sf_dir, *payload), m, SEED, payload, "nomem", ALGO)
    first = feed.where(F.col("o_orderkey") % 11 == 0).select("o_orderkey", F.col("o_orderkey").alias("seq"), F.lit("X").alias("o_orderstatus"))
    second = feed.where(F.col("o_orderkey") % 22 == 0).select("o_orderkey", (F.lit(1000000000) + F.col("o_orderkey")).alias("seq"), F.lit("Y").alias("o_orderstatus"))
    return changes.apply_updates(done, first.unionByName(second), "o_orderkey", ["o_orderstatus"]).select(F.col("o_orderkey").alias("key"), F.col("o_orderstatus").alias("status"))


def _after_deletes(key: str = "o_orderkey") -> str:
    """CTE left_over: slot and key after deletions and a refresh; the draws are of generation 1."""
    return f"""{sql.life('orders', 500)},
base AS ({sql.owner('(SELECT * FROM cands WHERE pos <= 1000)', 'pos, o_orderkey AS key', 'pos')}),
kept AS (SELECT row_number() OVER (ORDER BY slot) AS slot, key FROM base WHERE key % 7 <> 0),
gone AS (SELECT count(*) AS d FROM orders WHERE o_orderkey < 1000 AND o_orderkey % 7 = 0),
size AS (SELECT count(*) AS m FROM kept),
moved AS (SELECT o_orderkey + 1 - d AS pos, o_orderkey AS key FROM orders, gone WHERE o_orderkey >= 1000),
log AS (SELECT pos, key, m, row_number() OVER (ORDER BY pos) AS idx, 1 AS epoch FROM moved, size WHERE {sql.u('acc', '1', 'pos')} < m / pos),
{sql.chain("SELECT 1 AS epoch, max(m) AS m, count(*) AS n_cand FROM log", "m", "epoch, m")},
{sql.picks("m", "epoch, m")},
writes AS (SELECT p.slot, l.key FROM picked p JOIN final f USING (rank) JOIN log l USING (idx)),
left_over AS (SELECT slot, coalesce(w.key, k.key) AS key FROM kept k LEFT JOIN writes w USING (slot))"""


DELETES = f"WITH {_after_deletes()} SELECT slot, key FROM left_over"


@query(DELETES)
def q_deletes(spark, sf_dir):
    m, base, _ = ORDERS
    feed, sample = _seeded(spark, sf_dir)
    gone = feed.where((F.col("pos") <= base) & (F.col("o_orderkey") % 7 == 0)).select("o_orderkey")
    later = feed.where(F.col("pos") > base)
    done = changes.apply_deletes_then_refresh(sample, later, gone, "o_orderkey", base, gone.count(), SEED, ["o_orderkey"], "nomem", ALGO)
    return done.select("slot", F.col("o_orderkey").alias("key"))


def _change_log(spark, sf_dir):
    """Inserts after the base, and deletes of some base rows and of some inserted ones."""
    feed = orders(spark, sf_dir).select(F.col("o_orderkey").alias("key"), "pos")
    inserts = feed.where(F.col("pos") > 1000).select("key", F.lit("I").alias("op"), F.col("pos").alias("seq"))
    deletes = feed.where(((F.col("pos") > 1000) & (F.col("key") % 13 == 0)) | ((F.col("pos") <= 1000) & (F.col("key") % 7 == 0)))
    return inserts, deletes.select("key", F.lit("D").alias("op"), (F.col("pos") + 1000000000).alias("seq"))


@query("SELECT o_orderkey AS key, 'I' AS op FROM orders WHERE o_orderkey >= 1000 AND o_orderkey % 13 <> 0 UNION ALL SELECT o_orderkey, 'D' FROM orders WHERE o_orderkey < 1000 AND o_orderkey % 7 = 0")
def q_net_changes(spark, sf_dir):
    inserts, deletes = _change_log(spark, sf_dir)
    return changes.net_changes(inserts.unionByName(deletes), "key").select("key", "op")


@query("SELECT o_orderkey AS key FROM orders WHERE o_orderkey >= 1000 AND o_orderkey % 13 = 0")
def q_disjoint_check(spark, sf_dir):
    return changes.violations(*_change_log(spark, sf_dir), "key")


# ---- measures


@query(f"""WITH sizes(size) AS (VALUES (60::BIGINT), (600::BIGINT)), n AS (SELECT count(*) AS n FROM lineitem),
rows AS (SELECT size, n, unnest(range(601, n + 1)) AS pos FROM sizes, n)
SELECT size, round(sum(size::DOUBLE / pos), 4) AS exact, round(size * ln(max(n) / 600::DOUBLE), 4) AS approx, sum(({sql.u('acc', 'pos')} < size / pos)::INT)::BIGINT AS observed FROM rows GROUP BY size""")
def q_expected_cand(spark, sf_dir):
    n = line_count(spark, sf_dir)
    rows = feeds.positions(spark, 601, n).withColumn("size", F.explode(F.array(F.lit(60), F.lit(600))))
    hit = (seeding.uniform(SEED, "acc", "pos", algo=ALGO) < F.col("size") / F.col("pos")).cast("int")
    sums = rows.groupBy("size").agg(F.round(F.sum(F.col("size").cast("double") / F.col("pos")), 4).alias("exact"), F.sum(hit).alias("observed"))
    return sums.select(F.col("size").cast("long").alias("size"), "exact", F.round(F.col("size") * F.log(F.lit(n) / F.lit(600.0)), 4).alias("approx"), "observed")


ORDER_N = "SELECT count(*) AS n FROM orders"
FINAL_SIZES = [5, 100, 1000]


@query(f"""WITH {sql.sweep("SELECT m::BIGINT AS setting, m::BIGINT AS m, 1000::BIGINT AS base, greatest(1, n // 4) AS period FROM total, (VALUES " + ", ".join(f"({m})" for m in FINAL_SIZES) + ") v(m)", ORDER_N)}
SELECT m, c, round(m * (1 - pow(1 - 1 / m::DOUBLE, c)), 6) AS expected, round(1 - pow(1 - 1 / m::DOUBLE, c), 6) AS displaced, survivors AS observed FROM traffic WHERE c > 0""")
def q_expected_final(spark, sf_dir):
    """M1 on the orders: samples of three sizes, a refresh every quarter of the table."""
    feed = orders(spark, sf_dir)
    n = feed.count()
    log = workloads.sweep_log(spark, [(m, m, 1000, max(1, n // 4)) for m in FINAL_SIZES], n, SEED, ALGO, rows=feed)
    counts = precompute.local(log.groupBy(*workloads.BY).agg(F.count(F.lit(1)).alias("n_cand"), F.min("g").alias("_g1")))
    thrown = precompute.plan_array(counts, F.col("m"), SEED, F.col("_g1") - 1, False, ALGO, workloads.BY)
    seen = thrown.groupBy(*workloads.BY).agg(F.count(F.lit(1)).alias("observed")).join(counts, list(workloads.BY)).withColumnRenamed("n_cand", "c")
    final = precompute.expected_final(F.col("m"), F.col("c"))
    return seen.select("m", "c", F.round(final, 6).alias("expected"), F.round(final / F.col("m"), 6).alias("displaced"), "observed")


LINE_N = "SELECT count(*) AS n FROM lineitem"
ONE_SETTING = "SELECT 0::BIGINT AS setting, 600::BIGINT AS m, 600::BIGINT AS base, 600::BIGINT AS period"


def _io(methods: str) -> str:
    return f"WITH {sql.sweep(ONE_SETTING, LINE_N)} SELECT epoch, method, seq_read::BIGINT AS seq_read, seq_write::BIGINT AS seq_write, rand_read::BIGINT AS rand_read, rand_write::BIGINT AS rand_write FROM io WHERE method IN ({methods})"


def _line_traffic(spark, sf_dir):
    return workloads.traffic(spark, [(0, *LINES)], line_count(spark, sf_dir), SEED, ALGO)


def _io_query(spark, sf_dir, *methods):
    moved = _line_traffic(spark, sf_dir)
    counts = cost.io_counts(moved, workloads.BY)
    return counts.where(F.col("method").isin(*methods)).select("epoch", "method", "seq_read", "seq_write", "rand_read", "rand_write")


@query(_io("'immediate'"))
def q_io_immediate(spark, sf_dir):
    return _io_query(spark, sf_dir, "immediate")


@query(_io("'full_log', 'naive_full', 'planned_full'"))
def q_io_full_log(spark, sf_dir):
    return _io_query(spark, sf_dir, "full_log", "naive_full", "planned_full")


@query(_io("'cand_log', 'naive_cand'"))
def q_io_cand_log(spark, sf_dir):
    return _io_query(spark, sf_dir, "cand_log", "naive_cand")


@query(_io("'planned_cand', 'array_unsorted'"))
def q_io_refresh_blocks(spark, sf_dir):
    return _io_query(spark, sf_dir, "planned_cand", "array_unsorted")


# ---- measures on observed plans

BUFFERS = [1.0, 2.0, 3.0, 4.0, 5.0, 6.0, 8.0, 10.0]


@query(f"WITH {sql.sweep(ONE_SETTING, LINE_N)} SELECT epoch, c, slot_blocks AS observed, round(600 / 128::DOUBLE * (1 - pow(1 - 128 / 600::DOUBLE, c)), 6) AS expected FROM traffic")
def q_expected_blocks(spark, sf_dir):
    expected = cost.expected_blocks(F.lit(float(LINES[0])), F.col("c"))
    return _line_traffic(spark, sf_dir).select("epoch", "c", F.col("slot_blocks").alias("observed"), F.round(expected, 6).alias("expected"))


@query(f"""WITH thrown AS (SELECT e, i, (floor({sql.u('slot', 'e * 50 + i')} * 20) + 1)::BIGINT AS slot FROM range(0, 400) a(e), range(1, 51) b(i)),
last AS (SELECT e, slot, max(i) AS idx FROM thrown GROUP BY ALL), hits AS (SELECT idx, count(*) AS survived FROM last GROUP BY idx)
SELECT i AS idx, coalesce(survived, 0) AS survived, round(400 * pow(1 - 1 / 20::DOUBLE, 50 - i), 6) AS expected FROM range(1, 51) b(i) LEFT JOIN hits ON idx = i""")
def q_survival_curve(spark, sf_dir):
    """In how many of 400 refreshes each of 50 candidates survives, for 20 slots."""
    counts = spark.range(400).select(F.col("id").cast("int").alias("epoch"), F.lit(50).cast("long").alias("n_cand"))
    hits = precompute.plan_array(counts, 20, SEED, F.col("epoch") * 50, False, ALGO).groupBy("idx").agg(F.count(F.lit(1)).alias("survived"))
    chance = cost.survival_probability(F.lit(20), F.lit(50), F.col("idx"))
    return feeds.positions(spark, 1, 50).withColumnRenamed("pos", "idx").join(hits, "idx", "left").select("idx", F.coalesce("survived", F.lit(0)).alias("survived"), F.round(400 * chance, 6).alias("expected"))


@query(f"WITH {sql.refreshed('orders', 500, 1000, 'o_orderkey')} SELECT count(*) AS rows, count(DISTINCT slot) AS slots, min(slot) AS low, max(slot) AS high FROM sample")
def q_invariants(spark, sf_dir):
    return checks.invariants(_refreshed(spark, sf_dir, "stack"))


@query(f"""WITH {sql.sweep(ONE_SETTING, LINE_N)}, {sql.PARTS}, costs AS ({sql.strategies('io', 'setting')})
SELECT method, total_ms, round(total_ms / min(total_ms) OVER (), 6) AS times FROM costs""")
def q_speedup(spark, sf_dir):
    """How many times the cheapest strategy each one costs."""
    found = workloads.total_costs(spark, [(0, *LINES)], line_count(spark, sf_dir), SEED, ALGO)
    found = rounded(found.withColumnRenamed("strategy", "method"), "total_ms")
    return rounded(cost.speedup(found, "setting"), "times").select("method", "total_ms", "times")


@query(f"""WITH {sql.sweep("SELECT s::BIGINT AS setting, 100::BIGINT AS m, 200::BIGINT AS base, 500::BIGINT AS period FROM range(0, 100) r(s)", "SELECT count(*) AS n FROM events", "setting")}, {sql.PARTS},
runs AS (SELECT setting, strategy, sum((seq_read + seq_write) * 94 + rand_read * 8450 + rand_write * 5500)::BIGINT AS us FROM io JOIN parts USING (method) GROUP BY ALL),
sums AS (SELECT strategy, count(*) AS runs, sum(us)::BIGINT AS s, sum(us::HUGEINT * us)::DOUBLE AS q FROM runs GROUP BY strategy)
SELECT strategy, runs, round(s / runs / 1000, 6) AS mean_ms, round(sqrt((q - runs * (s / runs) * (s / runs)) / (runs - 1)) / 1000, 4) AS sd_ms FROM sums""")
def q_cost_runs(spark, sf_dir):
    """The mean of 100 runs of W2 on the events, with the deviation."""
    n = table(spark, sf_dir, "events").count()
    found = workloads.run_statistics(spark, (100, 200, 500), n, 100, ALGO)
    return found.select("strategy", "runs", F.round("mean_ms", 6).alias("mean_ms"), F.round("sd_ms", 4).alias("sd_ms"))


OBSERVED = f"""WITH n AS (SELECT count(*) AS n FROM orders), slots AS (SELECT slot, min(pos) AS first FROM (
  SELECT o_orderkey + 1 AS pos, (floor({sql.u('slot', 'o_orderkey + 1')} * (n // 3)) + 1)::BIGINT AS slot FROM orders, n) GROUP BY slot),
grid AS (SELECT n * k // 10 AS c, n // 3 AS m FROM n, range(0, 11) r(k)), seen AS (SELECT c, m, (SELECT count(*) FROM slots WHERE first <= c) AS s FROM grid)"""


def _observed(spark, sf_dir):
    feed = orders(spark, sf_dir)
    n = feed.count()
    return n // 3, workloads.observed_survivors(spark, feed, n // 3, [n * k // 10 for k in range(11)], SEED, ALGO)


def _by_method(found: DataFrame, names: tuple[str, ...], rows: list[tuple]) -> DataFrame:
    return found.select("n_cand", F.inline(F.array(*[F.struct(*[v.cast("long").alias(k) if i else F.lit(v).alias(k) for i, (k, v) in enumerate(zip(names, row, strict=True))]) for row in rows])))


@query(f"""{OBSERVED} SELECT c AS n_cand, 'array' AS method, 4 * m AS bytes FROM seen UNION ALL SELECT c, 'stack', 4 * s FROM seen
UNION ALL SELECT c, 'nomem', 8 FROM seen UNION ALL SELECT c, 'geometric_file', 32 * s FROM seen""")
def q_memory_observed(spark, sf_dir):
    """W7 on the orders as candidates, for a sample of a third of them: survivors as they are."""
    m, found = _observed(spark, sf_dir)
    s = F.col("survivors")
    return _by_method(found, ("method", "bytes"), [("array", F.lit(4 * m)), ("stack", 4 * s), ("nomem", F.lit(8)), ("geometric_file", 32 * s)])


@query(f"""{OBSERVED} SELECT c AS n_cand, 'array' AS method, c AS draws, s AS sorted FROM seen UNION ALL SELECT c, 'stack', s, 0 FROM seen
UNION ALL SELECT c, 'nomem', 2 * (m - 1), 0 FROM seen""")
def q_cpu_observed(spark, sf_dir):
    """W8 on the same candidates: numbers drawn and entries sorted."""
    m, found = _observed(spark, sf_dir)
    s = F.col("survivors")
    return _by_method(found, ("method", "draws", "sorted"), [("array", F.col("n_cand"), s), ("stack", s, F.lit(0)), ("nomem", F.lit(2 * (m - 1)), F.lit(0))])


@query(f"""WITH RECURSIVE {sql.life('lineitem', 600)}, linked AS (SELECT g, coalesce(lag(g) OVER (PARTITION BY slot ORDER BY g), 0) AS prev FROM cands WHERE g > 0),
flushes(buffer, flush, g) AS (
  SELECT b, 0::BIGINT, 0::BIGINT FROM (VALUES {", ".join(f"({int(600 * b / 100)}::BIGINT)" for b in BUFFERS)}) v(b)
  UNION ALL SELECT buffer, flush + 1, full_at FROM (
    SELECT f.buffer, f.flush, list_sort(list(c.g))[f.buffer] AS full_at FROM flushes f JOIN linked c ON c.g > f.g AND c.g <= f.g + 40 * f.buffer + 1000 AND c.prev <= f.g GROUP BY f.buffer, f.flush) WHERE full_at IS NOT NULL)
SELECT buffer, flush, g FROM flushes WHERE flush > 0""")
def q_gf_flushes(spark, sf_dir):
    """When the geometric file flushes, for buffers of 1 % to 10 % of a sample of 600 lines."""
    cands = seeding.candidates(lineitem(spark, sf_dir).select("pos"), LINES[0], SEED, ALGO).where("g > 0")
    return geomfile.flush_table(cands, [int(LINES[0] * p / 100) for p in BUFFERS])


@query("SELECT c AS checkpoint, count(o_orderkey) AS rows, max(o_orderkey) AS last_key FROM (VALUES (10::BIGINT), (500::BIGINT), (5000::BIGINT), (9999999::BIGINT)) v(c) LEFT JOIN orders ON o_orderkey + 1 <= c GROUP BY c")
def q_checkpoint_join(spark, sf_dir):
    """Rows up to each of a few checkpoints: a join by an inequality, its few rows broadcast."""
    marks = spark.createDataFrame([(10,), (500,), (5000,), (9999999,)], "checkpoint long")
    joined = orders(spark, sf_dir).join(F.broadcast(marks), F.col("pos") <= F.col("checkpoint"))
    counts = joined.groupBy("checkpoint").agg(F.count(F.lit(1)).alias("rows"), F.max("o_orderkey").alias("last_key"))
    return marks.join(counts, "checkpoint", "left").select("checkpoint", F.coalesce("rows", F.lit(0)).alias("rows"), "last_key")


@query(f"""WITH {sql.sweep(ONE_SETTING, LINE_N)}
SELECT epoch, c, rank() OVER (ORDER BY c DESC)::INT AS place, ntile(4) OVER (ORDER BY epoch)::INT AS quarter, c - lag(c) OVER (ORDER BY epoch) AS change,
  (sum(c) OVER (ORDER BY epoch RANGE BETWEEN 4 PRECEDING AND CURRENT ROW))::BIGINT AS last_five FROM traffic""")
def q_cost_curve_windows(spark, sf_dir):
    """The candidates of each period, by windows over the periods (one row for each)."""
    by_epoch = Window.orderBy("epoch")
    return _line_traffic(spark, sf_dir).select(
        "epoch", "c", F.rank().over(Window.orderBy(F.desc("c"))).alias("place"), F.ntile(4).over(by_epoch).alias("quarter"),
        (F.col("c") - F.lag("c").over(by_epoch)).alias("change"), F.sum("c").over(by_epoch.rangeBetween(-4, 0)).alias("last_five"),
    )


@query(f"WITH {sql.log('events', *EVENTS)} SELECT pos, event_type FROM feed WHERE pos > 2000 EXCEPT ALL SELECT pos, event_type FROM log")
def q_ignored_except(spark, sf_dir):
    """LG3 as a difference of bags."""
    m, base, _ = EVENTS
    feed = events(spark, sf_dir).select("pos", "event_type")
    return feed.where(F.col("pos") > base).exceptAll(candidate_log(feed, m, base, SEED, algo=ALGO).select("pos", "event_type"))


# ---- workloads

ONE_PERCENT = "SELECT 0::BIGINT AS setting, n // 100 AS m, n // 100 AS base, n // 100 AS period FROM total"


@query(f"""WITH RECURSIVE total AS ({LINE_N}), s AS (SELECT n, n // 100 AS m, n - n // 100 AS ins FROM total),
marks AS (SELECT DISTINCT round(pow(10, i / 4.0::DOUBLE))::BIGINT AS checkpoint FROM range(0, 60) t(i), s WHERE round(pow(10, i / 4.0::DOUBLE)) < ins UNION SELECT ins FROM s),
taken AS (SELECT pos - m AS i FROM (SELECT m, unnest(range(m + 1, n + 1)) AS pos FROM s) WHERE {sql.u('acc', 'pos')} < m / pos),
counted AS (SELECT checkpoint, (SELECT count(*) FROM taken WHERE i <= checkpoint) AS c FROM marks)
SELECT checkpoint, 'immediate' AS method, round(c * {sql.RAND_WRITE}, 6) AS ms FROM counted
UNION ALL SELECT checkpoint, 'full_log', round(((checkpoint + 127) // 128) * {sql.SEQ}, 6) FROM counted
UNION ALL SELECT checkpoint, 'cand_log', round(((c + 127) // 128) * {sql.SEQ}, 6) FROM counted""")
def q_cost_online_over_time(spark, sf_dir):
    n = line_count(spark, sf_dir)
    return rounded(workloads.online_over_time(spark, n // 100, n // 100, n, SEED, ALGO), "ms")


@query(f"""WITH {sql.sweep(ONE_PERCENT, LINE_N)}, {sql.PARTS},
upto AS (SELECT epoch, method, phase, {", ".join(f"(sum({k}) OVER w)::BIGINT AS {k}" for k in ("seq_read", "seq_write", "rand_read", "rand_write"))}
  FROM io WINDOW w AS (PARTITION BY method, phase ORDER BY epoch)) {sql.strategies('upto', 'epoch')}""")
def q_cost_total_over_time(spark, sf_dir):
    n = line_count(spark, sf_dir)
    found = workloads.total_over_time(spark, n // 100, n // 100, n // 100, n, SEED, ALGO)
    return rounded(found.withColumnRenamed("strategy", "method"), "online_ms", "offline_ms", "total_ms")


SHARES = [1, 5, 10, 50, 100, 200, 500]  # sizes in thousandths of the rows


def _size_settings(n):
    return [(s, n * s // 1000, max(n // 10, n * s // 1000), n // 100) for s in SHARES]


SIZE_SETTINGS = "SELECT s::BIGINT AS setting, n * s // 1000 AS m, greatest(n // 10, n * s // 1000) AS base, n // 100 AS period FROM total, (VALUES " + ", ".join(f"({s})" for s in SHARES) + ") v(s)"
PERIODS = [10, 100, 1000, 10_000]  # and all rows at once


def _period_settings(n):
    return [(p, 600, 600, p) for p in sorted({*PERIODS, n})]


def _online_sql(settings: str, restarts: int) -> str:
    return f"""WITH total AS ({LINE_N}), settings AS ({settings}),
inserted AS (SELECT setting, m, e AS epoch, least(period, n - base - (e - 1) * period) AS n FROM (SELECT s.*, n, unnest(range(1, (n - base + period - 1) // period + 1)) AS e FROM settings s, total)),
rows AS (SELECT s.*, unnest(range(base + 1, n + 1)) AS pos FROM settings s, total),
c AS (SELECT setting, (pos - 1 - base) // period + 1 AS epoch, count(*) AS c FROM rows WHERE {sql.u('acc', 'pos')} < m / pos GROUP BY ALL),
sums AS (SELECT setting, sum(coalesce(c, 0))::BIGINT AS c, sum((coalesce(c, 0) + 127) // 128)::BIGINT AS cb, sum((n + 127) // 128)::BIGINT AS nb, {restarts} * count(*) AS k
  FROM inserted LEFT JOIN c USING (setting, epoch) GROUP BY setting)
SELECT setting, 'immediate' AS method, round(c * {sql.RAND_WRITE}, 6) AS ms FROM sums
UNION ALL SELECT setting, 'full_log', round(nb * {sql.SEQ} + k * {sql.RAND_WRITE}, 6) FROM sums
UNION ALL SELECT setting, 'cand_log', round(cb * {sql.SEQ} + k * {sql.RAND_WRITE}, 6) FROM sums"""


@query(_online_sql(SIZE_SETTINGS.replace("n // 100 AS period", "n AS period"), 0))
def q_cost_online_by_size(spark, sf_dir):
    n = line_count(spark, sf_dir)
    settings = [(s, m, base, n) for s, m, base, _ in _size_settings(n)]
    return rounded(workloads.online_costs(workloads.online_counts(spark, settings, n, SEED, ALGO), restarts=False), "ms")


@query(f"WITH {sql.sweep(SIZE_SETTINGS, LINE_N)}, {sql.PARTS} {sql.strategies('io', 'setting')}")
def q_cost_total_by_size(spark, sf_dir):
    n = line_count(spark, sf_dir)
    found = workloads.total_costs(spark, _size_settings(n), n, SEED, ALGO)
    return rounded(found.withColumnRenamed("strategy", "method"), "online_ms", "offline_ms", "total_ms")


PERIOD_SETTINGS = "SELECT p::BIGINT AS setting, 600::BIGINT AS m, 600::BIGINT AS base, p::BIGINT AS period FROM (SELECT p FROM (VALUES " + ", ".join(f"({p})" for p in PERIODS) + ") v(p) UNION SELECT n FROM total)"


@query(_online_sql(PERIOD_SETTINGS, 1))
def q_cost_online_by_period(spark, sf_dir):
    n = line_count(spark, sf_dir)
    return rounded(workloads.online_costs(workloads.online_counts(spark, _period_settings(n), n, SEED, ALGO)), "ms")


@query(f"WITH {sql.sweep(PERIOD_SETTINGS, LINE_N)}, {sql.PARTS} {sql.strategies('io', 'setting')}")
def q_cost_total_by_period(spark, sf_dir):
    n = line_count(spark, sf_dir)
    found = workloads.total_costs(spark, _period_settings(n), n, SEED, ALGO)
    return rounded(found.withColumnRenamed("strategy", "method"), "online_ms", "offline_ms", "total_ms")


@query(f"""WITH {TENTHS}, e AS (SELECT c, m, least(m * (1 - pow(1 - 1 / m::DOUBLE, c)), m) AS x FROM grid)
SELECT c AS n_cand, 'array' AS method, (4 * m)::DOUBLE AS bytes FROM e UNION ALL SELECT c, 'stack', round(4 * x, 2) FROM e
UNION ALL SELECT c, 'nomem', 8::DOUBLE FROM e UNION ALL SELECT c, 'geometric_file', round(32 * x, 2) FROM e""")
def q_memory_model(spark, sf_dir):
    m, grid = _tenths(spark, sf_dir, "n_cand")
    return rounded(cost.memory_model(grid, m), "bytes", digits=2)


@query(f"""WITH {TENTHS}, e AS (SELECT c, m, m * (1 - pow(1 - 1 / m::DOUBLE, c)) AS x FROM grid)
SELECT c AS n_cand, 'array' AS method, c::DOUBLE AS draws, round(x, 2) AS sorted FROM e UNION ALL SELECT c, 'stack', round(x, 2), 0::DOUBLE FROM e UNION ALL SELECT c, 'nomem', (2 * (m - 1))::DOUBLE, 0::DOUBLE FROM e""")
def q_cpu_draws(spark, sf_dir):
    m, grid = _tenths(spark, sf_dir, "n_cand")
    return rounded(cost.cpu_model(grid, m), "draws", "sorted", digits=2)


@query(f"""WITH p(pct) AS (VALUES {", ".join(f"({b}::DOUBLE)" for b in BUFFERS)}), n AS (SELECT count(*) AS n, greatest(1, count(*) // 10) AS m FROM orders),
c AS (SELECT count(*) AS cands FROM orders, n WHERE o_orderkey + 1 > m AND {sql.u('acc', 'o_orderkey + 1')} < m / (o_orderkey + 1)),
b AS (SELECT pct, m::DOUBLE AS m, n - m AS ins, cands, greatest(1, floor(m * pct / 100)) AS b FROM p, n, c),
f AS (SELECT *, m * ln(m / (m - b)) AS per FROM b),
g AS (SELECT *, cands / per AS k, greatest(1, ceil(ln(b / 1024) / -ln(1 - b / m))) AS segs, m / 128 * (1 - pow(greatest(0, 1 - 128 / m), per)) AS touched, m * (1 - pow(1 - 1 / m, per)) AS final FROM f),
h AS (SELECT *, per / 128 AS cb, ins / k / 128 AS fb FROM g)
SELECT pct, 'file_read_write' AS method, round(k * (segs * 13.95 + ceil(b / 128) * 0.094) / 1000, 3) AS seconds FROM h
UNION ALL SELECT pct, 'file_write', round(k * (segs * 5.5 + ceil(b / 128) * 0.094) / 1000, 3) FROM h
UNION ALL SELECT pct, 'candidate', round((k * (cb * 0.094 + 5.5) + k * (cb + touched) * 0.094 * (1 - b / m)) / 1000, 3) FROM h
UNION ALL SELECT pct, 'full', round((k * (fb * 0.094 + 5.5) + k * (fb * (1 - exp(-final / fb)) + touched) * 0.094 * (1 - b / m)) / 1000, 3) FROM h""")
def q_gf_cost(spark, sf_dir):
    """W9 on the orders: a sample of a tenth of them, and the candidates among the others."""
    feed = orders(spark, sf_dir)
    n = feed.count()
    m = max(1, n // 10)
    taken = workloads.sweep_positions(spark, [(0, m, m, n)], n, SEED, ALGO, rows=feed).count()
    rows = geomfile.compare(geomfile.Setting(m, m, n - m, taken), BUFFERS)
    return rounded(spark.createDataFrame(rows, "pct double, method string, seconds double"), "seconds", digits=3)


# ---- accuracy


TRIAL = f"""WITH rows AS (SELECT s AS seed, event_id + 1 AS pos FROM events, range(0, 200) t(s)),
taken AS (SELECT * FROM rows WHERE {sql.u('acc', 'pos', seed='seed')} < 50 / pos),
later AS (SELECT *, row_number() OVER (PARTITION BY seed ORDER BY pos) AS g FROM taken WHERE pos > 50),
slots AS (SELECT seed, pos, pos AS slot FROM taken WHERE pos <= 50 UNION ALL SELECT seed, pos, (floor({sql.u('slot', 'g', seed='seed')} * 50) + 1)::BIGINT FROM later),
members AS (SELECT seed, slot, max(pos) AS pos FROM slots GROUP BY ALL)"""


def _trial(spark, sf_dir):
    """The samples of 50 of all events under 200 seeds."""
    feed = events(spark, sf_dir).select("pos")
    return feed, checks.members_by_seed(cost.repeat(feed, 200), 50, ALGO)


@query(f"{TRIAL} SELECT (pos - 1) * 10 // (SELECT count(*) FROM events) AS decile, count(*) AS hits FROM members GROUP BY 1")
def q_inclusion_counts(spark, sf_dir):
    feed, members = _trial(spark, sf_dir)
    return members.groupBy(F.expr(f"(pos - 1) * 10 div {feed.count()}").alias("decile")).agg(F.count(F.lit(1)).alias("hits"))


@query(f"""{TRIAL}, hits AS (SELECT pos, count(*) AS hits FROM members GROUP BY pos), s AS (SELECT sum(hits)::BIGINT AS s, sum(hits * hits)::BIGINT AS q FROM hits),
n AS (SELECT count(*) AS n, 200 * 50 / count(*)::DOUBLE AS e FROM events)
SELECT round((q - 2 * e * s + n * e * e) / (e * (1 - 50 / n::DOUBLE)), 4) AS chi_square, n - 1 AS degrees FROM s, n""")
def q_inclusion_test(spark, sf_dir):
    feed, members = _trial(spark, sf_dir)
    return rounded(checks.inclusion_test(members, 200, 50, feed.count()), "chi_square", digits=4)


@query(f"""{TRIAL}, pairs AS (SELECT x.pos AS a, y.pos AS b, count(*) AS hits FROM members x JOIN members y ON x.seed = y.seed AND x.pos < y.pos GROUP BY ALL)
SELECT hits, count(*) AS pairs FROM pairs GROUP BY hits""")
def q_pair_inclusion(spark, sf_dir):
    return checks.pair_counts(_trial(spark, sf_dir)[1])


AFTER_BASE, AFTER_SIZE = 200, 20


@query(f"""WITH rows AS (SELECT s AS seed, event_id + 1 AS pos FROM events, range(0, 200) t(s)),
taken AS (SELECT * FROM rows WHERE pos <= {AFTER_BASE} AND {sql.u('acc', 'pos', seed='seed')} < {AFTER_SIZE} / pos),
later AS (SELECT *, row_number() OVER (PARTITION BY seed ORDER BY pos) AS g FROM taken WHERE pos > {AFTER_SIZE}),
thrown_at AS (SELECT seed, pos, pos AS slot FROM taken WHERE pos <= {AFTER_SIZE} UNION ALL SELECT seed, pos, (floor({sql.u('slot', 'g', seed='seed')} * {AFTER_SIZE}) + 1)::BIGINT FROM later),
members AS (SELECT seed, slot, max(pos) AS pos FROM thrown_at GROUP BY ALL),
kept AS (SELECT seed, pos AS p, row_number() OVER (PARTITION BY seed ORDER BY pos) AS slot FROM members WHERE pos % 3 <> 0),
sizes AS (SELECT seed, count(*) AS m FROM kept GROUP BY seed),
log AS (SELECT *, row_number() OVER (PARTITION BY seed ORDER BY pos) AS idx, 1 AS epoch FROM (
  SELECT seed, m, pos, pos - {AFTER_BASE // 3} AS place FROM rows JOIN sizes USING (seed) WHERE pos > {AFTER_BASE}) WHERE {sql.u('acc', '1', 'place', seed='seed')} < m / place),
{sql.chain("SELECT seed, m, epoch, count(*) AS n_cand FROM log GROUP BY ALL", "m", "seed, m, epoch", seed="seed")},
{sql.picks("m", "seed, m, epoch", seed="seed")},
writes AS (SELECT p.seed, p.slot, l.pos FROM picked p JOIN final f USING (seed, rank) JOIN log l USING (seed, idx))
SELECT coalesce(w.pos, p) * 10 // (SELECT count(*) + 1 FROM events) AS tenth, count(*) AS hits FROM kept LEFT JOIN writes w USING (seed, slot) GROUP BY 1""")
def q_inclusion_after_deletes(spark, sf_dir):
    """Where the members of 200 samples lie after a third of the base was deleted and the other
    events were inserted."""
    feed = events(spark, sf_dir).select("pos")
    n = feed.count()
    gone = F.col("pos") % 3 == 0
    members = checks.members_after_deletes(cost.repeat(feed, 200), AFTER_SIZE, AFTER_BASE, gone, ALGO)
    return members.groupBy(F.expr(f"pos * 10 div {n + 1}").alias("tenth")).agg(F.count(F.lit(1)).alias("hits"))


@query(f"""WITH thrown AS (SELECT DISTINCT e, (floor({sql.u('slot', 'e * 150 + i')} * 100) + 1)::BIGINT AS slot FROM range(0, 200) a(e), range(1, 151) b(i))
SELECT slot, count(*) AS hits FROM thrown GROUP BY slot""")
def q_slot_frequency(spark, sf_dir):
    counts = spark.range(200).select(F.col("id").cast("int").alias("epoch"), F.lit(150).cast("long").alias("n_cand"))
    return checks.slot_frequency(precompute.plan_array(counts, 100, SEED, F.col("epoch") * 150, False, ALGO))


# ---- other feeds


@query(f"WITH {sql.life('view', 500)} {sql.owner('cands', 'o_orderkey AS key, c_mktsegment AS segment', 'pos')}")
def q_view_feed_sample(spark, sf_dir):
    view = orders(spark, sf_dir).join(table(spark, sf_dir, "customer"), F.col("o_custkey") == F.col("c_custkey")).select("pos", "o_orderkey", "c_mktsegment")
    return refresh.immediate(view, 500, SEED, ["o_orderkey", "c_mktsegment"], ALGO).select("slot", F.col("o_orderkey").alias("key"), F.col("c_mktsegment").alias("segment"))


@query(f"WITH {sql.life('documents', 50)} {sql.owner('cands', 'doc_id, lang, n_chars', 'pos')}")
def q_doc_sample(spark, sf_dir):
    feed = feeds.by_key(table(spark, sf_dir, "documents").select("doc_id", "lang", "n_chars"), F.col("doc_id"))
    return refresh.immediate(feed, 50, SEED, ["doc_id", "lang", "n_chars"], ALGO).drop("pos")


@query(f"WITH {sql.life('embeddings', 40)} SELECT slot, vec_id, label, len(embedding)::INT AS dim, round(sqrt(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE))), 3) AS norm FROM ({sql.owner('cands', 'vec_id, label, embedding', 'pos')})")
def q_embedding_sample(spark, sf_dir):
    feed = feeds.by_key(table(spark, sf_dir, "embeddings"), F.col("vec_id"))
    norm = F.sqrt(F.aggregate("embedding", F.lit(0.0), lambda a, x: a + x.cast("double") * x.cast("double")))
    found = refresh.immediate(feed, 40, SEED, ["vec_id", "label", "embedding"], ALGO)
    return found.select("slot", "vec_id", "label", F.size("embedding").alias("dim"), F.round(norm, 3).alias("norm"))


@query(f"WITH {sql.life('events', 500)} SELECT slot, event_id, nullif(regexp_extract(props, '\"k\": *(-?[0-9]+)', 1), '')::INT AS k FROM ({sql.owner('cands', 'event_id, props', 'pos')})")
def q_event_props_sample(spark, sf_dir):
    found = refresh.immediate(events(spark, sf_dir), EVENTS[0], SEED, ["event_id", "props"], ALGO)
    return found.select("slot", "event_id", F.from_json("props", "map<string,int>")["k"].alias("k"))


@query(f"WITH {sql.life('pages', 20)} {sql.owner('cands', 'page_id, url', 'pos')}")
def q_page_sample(spark, sf_dir):
    feed = feeds.by_key(table(spark, sf_dir, "pages").select("page_id", "url"), F.col("page_id"))
    return refresh.immediate(feed, 20, SEED, ["page_id", "url"], ALGO).drop("pos")


@query(f"WITH {sql.life('conversations', 40)} {sql.owner('cands', 'conv_id, turn, role', 'pos')}")
def q_conversation_sample(spark, sf_dir):
    feed = feeds.by_order(table(spark, sf_dir, "conversations"), ["conv_id", "turn", "role", "text"])
    return refresh.immediate(feed, 40, SEED, ["conv_id", "turn", "role"], ALGO).drop("pos")


@query(f"""WITH feed AS (SELECT event_type, event_id, row_number() OVER (PARTITION BY event_type ORDER BY event_id) AS pos FROM events),
taken AS (SELECT * FROM feed WHERE {sql.u('acc', 'pos')} < 30 / pos),
later AS (SELECT *, row_number() OVER (PARTITION BY event_type ORDER BY pos) AS g FROM taken WHERE pos > 30),
slots AS (SELECT event_type, event_id, pos, pos AS slot FROM taken WHERE pos <= 30 UNION ALL SELECT event_type, event_id, pos, (floor({sql.u('slot', 'g')} * 30) + 1)::BIGINT FROM later)
SELECT event_type, slot, arg_max(event_id, pos) AS event_id FROM slots GROUP BY ALL""")
def q_strata_sample(spark, sf_dir):
    """A sample of 30 rows of each event type, each with a numbering of its own."""
    return seeding.strata_samples(events(spark, sf_dir).select("event_type", "event_id"), "event_type", "event_id", 30, SEED, ["event_id"], ALGO)


# ---- estimates from samples


def _line_sample(spark, sf_dir):
    return refresh.immediate(lineitem(spark, sf_dir), LINES[0], SEED, ["l_extendedprice", "l_discount"], ALGO)


REVENUE = "(l_extendedprice::DECIMAL(12,2) * (1 - l_discount::DECIMAL(4,2)))"


@query(f"""WITH {sql.life('lineitem', 600)}, sample AS ({sql.owner('cands', REVENUE + '::DECIMAL(18,4) AS v', 'pos')}), n AS ({LINE_N}),
s AS (SELECT max(n)::DOUBLE AS rows, count(*)::DOUBLE AS k, sum(v)::DOUBLE AS s, sum(v::DECIMAL(19,4) * v::DECIMAL(19,4))::DOUBLE AS q FROM sample, n),
e AS (SELECT rows * (s / k) AS estimate, rows * sqrt(((q - k * (s / k) * (s / k)) / (k - 1)) / k * (1 - k / rows)) AS se FROM s)
SELECT round(estimate, 1) AS estimate, round(se, 1) AS se, round(estimate - 1.959964 * se, 1) AS low, round(estimate + 1.959964 * se, 1) AS high FROM e""")
def q_est_revenue(spark, sf_dir):
    value = (F.col("l_extendedprice").cast("decimal(12,2)") * (1 - F.col("l_discount").cast("decimal(4,2)"))).cast("decimal(18,4)")
    return rounded(estimate.est_total(_line_sample(spark, sf_dir), value, line_count(spark, sf_dir)), "estimate", "se", "low", "high", digits=1)


ORDER_SAMPLE = f"WITH {sql.life('orders', 500)}, n AS (SELECT count(*) AS n FROM orders), sample AS ({sql.owner('cands', 'o_orderkey, o_custkey, o_orderstatus AS status, o_orderpriority AS priority, o_totalprice AS price', 'pos')})"


def _groups(grouping: str) -> str:
    return f"{ORDER_SAMPLE} SELECT status, priority, round(count(*) * max(n) / 500::DOUBLE, 3) AS estimate FROM sample, n GROUP BY {grouping}"


def _order_sample(spark, sf_dir):
    found = refresh.immediate(orders(spark, sf_dir), 500, SEED, ["o_orderkey", "o_custkey", "o_orderstatus", "o_orderpriority", "o_totalprice"], ALGO)
    return found.withColumnsRenamed({"o_orderstatus": "status", "o_orderpriority": "priority", "o_totalprice": "price"})


def _est_groups(spark, sf_dir, how):
    n = table(spark, sf_dir, "orders").count()
    return rounded(estimate.est_groups(_order_sample(spark, sf_dir), ["status", "priority"], 500, n, how), "estimate", digits=3)


@query(_groups("CUBE (status, priority)"))
def q_est_cube(spark, sf_dir):
    return _est_groups(spark, sf_dir, "cube")


@query(_groups("ROLLUP (status, priority)"))
def q_est_rollup(spark, sf_dir):
    return _est_groups(spark, sf_dir, "rollup")


@query(_groups("GROUPING SETS ((status), (priority))"))
def q_est_grouping_sets(spark, sf_dir):
    return _est_groups(spark, sf_dir, "sets")


@query(f"""{ORDER_SAMPLE}, f AS (SELECT count(*) AS f FROM sample GROUP BY o_custkey)
SELECT round(sqrt(max(n)::DOUBLE / sum(f)) * sum((f = 1)::INT) + sum((f > 1)::INT), 4) AS estimate FROM f, n""")
def q_est_distinct(spark, sf_dir):
    return rounded(estimate.est_distinct(_order_sample(spark, sf_dir), "o_custkey", table(spark, sf_dir, "orders").count()), "estimate", digits=4)


@query(f"{ORDER_SAMPLE} SELECT o_orderkey AS key, price FROM sample ORDER BY price DESC, o_orderkey LIMIT 10")
def q_sample_topk(spark, sf_dir):
    return estimate.top_rows(_order_sample(spark, sf_dir), "price", "o_orderkey").select(F.col("o_orderkey").alias("key"), "price")


@query(f"WITH {sql.life('events', 500)} SELECT floor(epoch(ts))::BIGINT - floor(epoch(ts))::BIGINT % 3600 AS window_start, count(*) AS candidates FROM cands WHERE pos > 2000 GROUP BY 1")
def q_stream_window_rate(spark, sf_dir):
    log = candidate_log(events(spark, sf_dir), EVENTS[0], EVENTS[1], SEED, algo=ALGO)
    return candidate_rate(log, "ts")


PRICES = "price::DECIMAL(12,2)"


def _totals(value: str) -> str:
    """CTE e: estimate and standard error of a total, from the orders' sample."""
    return f"""{ORDER_SAMPLE}, s AS (SELECT max(n)::DOUBLE AS rows, count(*)::DOUBLE AS k, sum({value})::DOUBLE AS s, sum(({value})::DECIMAL(18,2) * ({value})::DECIMAL(18,2))::DOUBLE AS q FROM sample, n),
e AS (SELECT rows, rows * (s / k) AS estimate, rows * sqrt(((q - k * (s / k) * (s / k)) / (k - 1)) / k * (1 - k / rows)) AS se FROM s)"""


@query(f"{_totals('(price > 150000)::INT')} SELECT round(estimate, 3) AS estimate, round(se, 3) AS se, round(estimate - 1.959964 * se, 3) AS low, round(estimate + 1.959964 * se, 3) AS high FROM e")
def q_est_count(spark, sf_dir):
    found = estimate.est_count(_order_sample(spark, sf_dir), F.col("price") > 150000, table(spark, sf_dir, "orders").count())
    return rounded(found, "estimate", "se", "low", "high", digits=3)


@query(f"{_totals(PRICES)} SELECT round(estimate / rows, 3) AS estimate, round(se / rows, 3) AS se, round((estimate - 1.959964 * se) / rows, 3) AS low, round((estimate + 1.959964 * se) / rows, 3) AS high FROM e")
def q_est_avg(spark, sf_dir):
    found = estimate.est_avg(_order_sample(spark, sf_dir), F.col("price").cast("decimal(12,2)"), table(spark, sf_dir, "orders").count())
    return rounded(found, "estimate", "se", "low", "high", digits=3)


@query(f"""{ORDER_SAMPLE}, h AS (SELECT priority, count(*) AS hits, count(*) / 500::DOUBLE AS p FROM sample GROUP BY priority)
SELECT priority, hits, round(p * n, 3) AS estimate, round(greatest(0, p - 1.959964 * sqrt(p * (1 - p) / 500::DOUBLE)) * n, 3) AS low FROM h, n WHERE p >= 0.19""")
def q_heavy_items(spark, sf_dir):
    found = estimate.heavy_items(_order_sample(spark, sf_dir), "priority", 0.19, table(spark, sf_dir, "orders").count())
    return rounded(found, "estimate", "low", digits=3)


@query(f"""{ORDER_SAMPLE}, v AS (SELECT list(price ORDER BY price) AS v FROM sample), w AS (SELECT v, 1.959964 * sqrt(500 * 0.9 * (1 - 0.9::DOUBLE)) AS wide FROM v)
SELECT v[ceil(500 * 0.9::DOUBLE)::INT] AS estimate, v[ceil(500 * 0.9::DOUBLE - wide)::INT] AS low, v[ceil(500 * 0.9::DOUBLE + wide + 1)::INT] AS high FROM w""")
def q_est_quantile(spark, sf_dir):
    return estimate.est_quantile(_order_sample(spark, sf_dir), "price", 0.9)


@query(f"""WITH {sql.life('events', 500)}, c AS (SELECT floor(epoch(ts))::BIGINT AS s FROM cands WHERE pos > 2000),
w AS (SELECT s, s - s % 1200 - i * 1200 AS window_start FROM c, range(0, 3) r(i)) SELECT window_start, count(*) AS candidates FROM w WHERE s < window_start + 3600 GROUP BY 1""")
def q_stream_sliding_rate(spark, sf_dir):
    return sliding_rate(candidate_log(events(spark, sf_dir), EVENTS[0], EVENTS[1], SEED, algo=ALGO), "ts")


@query(f"""WITH {sql.life('events', 500)}, c AS (SELECT event_type, ts, lag(ts) OVER (PARTITION BY event_type ORDER BY ts) AS before FROM cands WHERE pos > 2000),
s AS (SELECT *, sum((before IS NULL OR ts >= before + INTERVAL 1800 SECOND)::INT) OVER (PARTITION BY event_type ORDER BY ts) AS k FROM c)
SELECT event_type, floor(epoch(min(ts)))::BIGINT AS session_start, count(*) AS candidates FROM s GROUP BY event_type, k""")
def q_stream_session_rate(spark, sf_dir):
    found = session_rate(candidate_log(events(spark, sf_dir), EVENTS[0], EVENTS[1], SEED, algo=ALGO), "event_type", "ts")
    # seconds of the wall clock, whatever the session's time zone
    zone = F.unix_timestamp(F.lit("1970-01-01 00:00:00").cast("timestamp"))
    return found.withColumn("session_start", F.col("session_start") - zone)


# ---- the keeper: storage, logged changes, retries


def _keeper(spark, sf_dir, log):
    m, base, _ = ORDERS
    feed = table(spark, sf_dir, "orders")
    keeper = SampleKeeper.create(spark, work_dir(spark, "keeper"), feed.where(F.col("o_orderkey") < base), m, SEED, ["o_orderkey"], "o_orderkey", log=log, algo=ALGO)
    return keeper, feed.where(F.col("o_orderkey") >= base)


@query(REFRESHED)
def q_keeper_candidates(spark, sf_dir):
    """Two batches, the second one sent twice, and a replayed plan, all through storage."""
    keeper, later = _keeper(spark, sf_dir, "candidate")
    half = table(spark, sf_dir, "orders").count() // 2
    keeper.insert(later.where(F.col("o_orderkey") < half), 1)
    for _ in range(2):
        keeper.insert(later.where(F.col("o_orderkey") >= half), 2)
    keeper.refresh("nomem")
    return keeper.read().select("slot", "pos", "epoch", F.col("o_orderkey").alias("key"))


@query(f"""WITH {_after_deletes()}
SELECT slot, key, CASE WHEN key % 11 = 0 THEN 'X' ELSE o_orderstatus END AS status FROM left_over JOIN orders ON key = o_orderkey""")
def q_keeper_changes(spark, sf_dir):
    """A full log with deletions and updates recorded as they come."""
    keeper, later = _keeper(spark, sf_dir, "full")
    every = table(spark, sf_dir, "orders")
    keeper.insert(later)
    keeper.delete(every.where((F.col("o_orderkey") < ORDERS[1]) & (F.col("o_orderkey") % 7 == 0)))
    keeper.update(every.where(F.col("o_orderkey") % 11 == 0).select("o_orderkey", F.col("o_orderkey").alias("seq"), F.lit("X").alias("o_orderstatus")), ["o_orderstatus"])
    keeper.refresh("nomem")
    return keeper.read().select("slot", F.col("o_orderkey").alias("key"), F.col("o_orderstatus").alias("status"))


# ---- without SQL: other draws, walks, and the paper's own size


@query()
def q_skip_log(spark, sf_dir):
    n = line_count(spark, sf_dir)
    return candidate_positions(spark, LINES[1] + 1, n, LINES[0], SEED, block=4096)


@query()
def q_pick_slots_scan(spark, sf_dir):
    return precompute.pick_slots_by_walk(spark, 400, 1000, SEED, "scan", block=128)


@query()
def q_pick_slots_skip(spark, sf_dir):
    return precompute.pick_slots_by_walk(spark, 400, 1000, SEED, "skip", block=128)


@query()
def q_udtf_plan(spark, sf_dir):
    from .functions.udx import SamplePlan

    return SamplePlan(F.lit(1000), F.lit(1500), F.lit(SEED))


def _scaled(n: int, x: int) -> int:
    """What ``x`` of the 101 million published rows are of ``n``."""
    return max(1, n * x // (101 * PAPER_SIZE))


def _scaled_sql(x: int | str) -> str:
    return f"greatest(1, n * {x} // {101 * PAPER_SIZE})"


def _paper_feed(spark, sf_dir):
    feed = orders(spark, sf_dir).select("pos")
    return feed, feed.count()


@query(ORACLES["q_cost_online_over_time"].replace(LINE_N, ORDER_N).replace("n // 100", _scaled_sql(PAPER_SIZE)))
def q_paper_online(spark, sf_dir):
    """W1 at the published shares of the orders: one part sample rows, 100 parts insertions."""
    feed, n = _paper_feed(spark, sf_dir)
    m = _scaled(n, PAPER_SIZE)
    return rounded(workloads.online_over_time(spark, m, m, n, SEED, ALGO, rows=feed), "ms")


PAPER_PERIODS = (10_000, 100_000, PAPER_SIZE, 100_000_000)
PAPER_PERIODS_SQL = f"SELECT x::BIGINT AS setting, {_scaled_sql(PAPER_SIZE)} AS m, {_scaled_sql(PAPER_SIZE)} AS base, {_scaled_sql('x')} AS period FROM total, (VALUES " + ", ".join(f"({x}::BIGINT)" for x in PAPER_PERIODS) + ") v(x)"


def _paper_periods(n):
    m = _scaled(n, PAPER_SIZE)
    return [(x, m, m, _scaled(n, x)) for x in PAPER_PERIODS]


PAPER_SETTINGS = {"size": [(x, x, max(PAPER_SIZE, x), PAPER_SIZE) for x in (100_000, PAPER_SIZE, 10_000_000, 50_000_000)], "period": [(p, PAPER_SIZE, PAPER_SIZE, p) for p in (10_000, 100_000, PAPER_SIZE, 100_000_000)]}


@query(ORACLES["q_cost_total_over_time"].replace(LINE_N, ORDER_N).replace("n // 100", _scaled_sql(PAPER_SIZE)))
def q_paper_total(spark, sf_dir):
    """W2 at the published shares of the orders, a refresh after every hundredth of the insertions."""
    feed, n = _paper_feed(spark, sf_dir)
    m = _scaled(n, PAPER_SIZE)
    found = workloads.total_over_time(spark, m, m, m, n, SEED, ALGO, rows=feed)
    return rounded(found.withColumnRenamed("strategy", "method"), "online_ms", "offline_ms", "total_ms")


PAPER_SIZES = (100_000, PAPER_SIZE, 10_000_000, 50_000_000)
PAPER_SIZES_SQL = f"SELECT x::BIGINT AS setting, {_scaled_sql('x')} AS m, greatest({_scaled_sql(PAPER_SIZE)}, {_scaled_sql('x')}) AS base, n AS period FROM total, (VALUES " + ", ".join(f"({x}::BIGINT)" for x in PAPER_SIZES) + ") v(x)"


@query(_online_sql(PAPER_SIZES_SQL, 0).replace(LINE_N, ORDER_N))
def q_paper_online_by_size(spark, sf_dir):
    """W3 at the published shares of the orders: samples of 0.1 % to 50 % of the insertions, each named by
    its published size."""
    feed, n = _paper_feed(spark, sf_dir)
    settings = [(x, _scaled(n, x), max(_scaled(n, PAPER_SIZE), _scaled(n, x)), n) for x in PAPER_SIZES]
    return rounded(workloads.online_costs(workloads.online_counts(spark, settings, n, SEED, ALGO, rows=feed), restarts=False), "ms")


@query()
def q_paper_total_by_size(spark, sf_dir):
    """W4 at the published size, up to a sample of 10 %; the 50 % point, 35 million candidates, is in
    q_paper_online_by_size and, with its refreshes, in q_cost_total_by_size."""
    return workloads.total_costs(spark, PAPER_SETTINGS["size"][:3], 101 * PAPER_SIZE, SEED)


@query(_online_sql(PAPER_PERIODS_SQL, 1).replace(LINE_N, ORDER_N))
def q_paper_online_by_period(spark, sf_dir):
    """W5 at the published shares of the orders; a setting is named by its published period."""
    feed, n = _paper_feed(spark, sf_dir)
    return rounded(workloads.online_costs(workloads.online_counts(spark, _paper_periods(n), n, SEED, ALGO, rows=feed)), "ms")


@query(f"WITH {sql.sweep(PAPER_PERIODS_SQL, ORDER_N)}, {sql.PARTS} {sql.strategies('io', 'setting')}")
def q_paper_total_by_period(spark, sf_dir):
    """W6 at the published shares of the orders; a setting is named by its published period."""
    feed, n = _paper_feed(spark, sf_dir)
    found = workloads.total_costs(spark, _paper_periods(n), n, SEED, ALGO, rows=feed)
    return rounded(found.withColumnRenamed("strategy", "method"), "online_ms", "offline_ms", "total_ms")


@query()
def q_refresh_seconds(spark, sf_dir):
    """W8, measured: seconds that each plan takes here for a sample of 100,000."""
    rows = workloads.time_refresh(spark, 100_000, [1000, 100_000, 250_000], SEED)
    return spark.createDataFrame(rows, "n_cand long, method string, seconds double")


def entry(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A sample of 50 of the first 200 events, refreshed once from the candidates of the rest."""
    feed = feeds.by_key(table(spark, sf_dir, "events"), F.col("event_id"))
    payload = ["event_id", "event_type", "value"]
    base = seeding.seed_sample(feed.where(F.col("pos") <= 200), 50, SEED, payload).withColumn("epoch", F.lit(0))
    return refresh.refresh(base, candidate_log(feed, 50, 200, SEED), 50, SEED, payload, "nomem")


__all__ = ["ORACLES", "QUERIES", "entry", "epoch_of", "spread"]
