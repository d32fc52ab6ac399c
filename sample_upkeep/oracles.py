"""DuckDB SQL for the registered queries, built from a few shared parts."""

from __future__ import annotations

SEED = 7
SEQ, RAND_READ, RAND_WRITE = "0.094::DOUBLE", "8.45::DOUBLE", "5.5::DOUBLE"


def u(tag: str, *keys: str, seed: str = str(SEED)) -> str:
    """The keyed draw as SQL."""
    return f"(('0x' || substr(md5(concat_ws(':', {seed}, '{tag}', {', '.join(keys)})), 1, 13))::BIGINT / 4503599627370496::DOUBLE)"


FEEDS = {
    "orders": "SELECT o_orderkey + 1 AS pos, * FROM orders",
    "events": "SELECT event_id + 1 AS pos, * FROM events",
    "lineitem": "SELECT row_number() OVER (ORDER BY l_orderkey, l_partkey, l_suppkey, l_linenumber, l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus, l_shipdate) AS pos, * FROM lineitem",
    "documents": "SELECT doc_id + 1 AS pos, doc_id, lang, n_chars FROM documents",
    "embeddings": "SELECT vec_id + 1 AS pos, * FROM embeddings",
    "pages": "SELECT page_id + 1 AS pos, page_id, url FROM pages",
    "conversations": "SELECT row_number() OVER (ORDER BY conv_id, turn, role, text) AS pos, * FROM conversations",
    "view": "SELECT o_orderkey + 1 AS pos, o_orderkey, c_mktsegment FROM orders JOIN customer ON o_custkey = c_custkey",
}


def life(feed: str, m: int) -> str:
    """CTEs feed and cands: the reservoir's candidates over the sample's whole life."""
    return f"""
feed AS ({FEEDS.get(feed, feed)}),
taken AS (SELECT * FROM feed WHERE {u('acc', 'pos')} < {m} / pos),
numbered AS (SELECT *, row_number() OVER (ORDER BY pos) AS g FROM taken WHERE pos > {m}),
cands AS (
  SELECT *, 0::BIGINT AS g, pos::BIGINT AS slot FROM taken WHERE pos <= {m}
  UNION ALL SELECT *, (floor({u('slot', 'g')} * {m}) + 1)::BIGINT AS slot FROM numbered)"""


def log(feed: str, m: int, base: int, period: int | None) -> str:
    """life, and CTE log: epoch and idx of the candidates after the base."""
    epoch = "1" if period is None else f"((pos - 1 - {base}) // {period} + 1)"
    return life(feed, m) + f""",
timed AS (SELECT *, {epoch}::INT AS epoch FROM cands WHERE pos > {base}),
log AS (SELECT *, (g - min(g) OVER (PARTITION BY epoch) + 1)::BIGINT AS idx FROM timed)"""


def chain(counts: str, m: str, by: str = "epoch", extra: str = "", seed: str = str(SEED)) -> str:
    """CTEs final (by, rank, idx, n_final): the survivors of each epoch by geometric gaps."""
    return f"""
counts AS ({counts}),
ks AS (SELECT {by}, n_cand{extra}, unnest(range(0, least({m}, n_cand)))::BIGINT AS k FROM counts),
steps AS (SELECT *, CASE WHEN k = 0 THEN 0 ELSE floor(ln(1 - {u('gap', 'epoch', 'k', seed=seed)}) / ln(k::DOUBLE / {m}::DOUBLE))::BIGINT + 1 END AS step FROM ks),
walked AS (SELECT *, (n_cand - sum(step) OVER (PARTITION BY {by} ORDER BY k))::BIGINT AS idx FROM steps),
alive AS (SELECT *, count(*) OVER (PARTITION BY {by}) AS n_final FROM walked WHERE idx >= 1),
final AS (SELECT {by}, (n_final - k)::BIGINT AS rank, idx, n_final FROM alive)"""


def picks(m: str, by: str = "epoch", seed: str = str(SEED)) -> str:
    """CTEs picked (by, rank, slot), from final."""
    return f"""
quota AS (SELECT {by}, max(n_final) AS quota FROM final GROUP BY {by}),
slots AS (SELECT {by}, quota, unnest(range(1, {m} + 1))::BIGINT AS slot FROM quota),
drawn AS (SELECT *, row_number() OVER (PARTITION BY {by} ORDER BY {u('pick', 'epoch', 'slot', seed=seed)}, slot) AS place FROM slots),
picked AS (SELECT {by}, slot, row_number() OVER (PARTITION BY {by} ORDER BY slot) AS rank FROM drawn WHERE place <= quota)"""


def owner(source: str, columns: str, order: str) -> str:
    """The row of each slot that comes last by ``order``."""
    return f"SELECT slot, {columns} FROM (SELECT *, row_number() OVER (PARTITION BY slot ORDER BY {order} DESC) AS newest FROM {source}) WHERE newest = 1"


def refreshed(feed: str, m: int, base: int, key: str, period: int | None = None) -> str:
    """CTE sample: slot, pos, epoch, key after planned refreshes."""
    return f"""{log(feed, m, base, period)},
{chain("SELECT epoch, count(*) AS n_cand FROM log GROUP BY epoch", str(m))},
{picks(str(m))},
writes AS (SELECT p.slot, l.pos, l.epoch, l.{key} AS key FROM picked p JOIN final f USING (epoch, rank) JOIN log l USING (epoch, idx)),
base AS ({owner(f"(SELECT * FROM cands WHERE pos <= {base})", f"pos, 0 AS epoch, {key} AS key", "pos")}),
every AS (SELECT slot, pos, epoch, key FROM base UNION ALL SELECT slot, pos, epoch, key FROM writes),
sample AS ({owner("every", "pos, epoch, key", "epoch")})"""


def sweep(settings: str, n: str, seed: str = str(SEED)) -> str:
    """CTE traffic: what each epoch of each setting moves, for settings (setting, m, base, period)."""
    by = "setting, m, epoch"
    return f"""
total AS ({n}),
settings AS ({settings}),
taken AS (
  SELECT setting, m, ((pos - 1 - base) // period + 1)::INT AS epoch, pos
  FROM settings s, (SELECT unnest(range(1, n + 1)) AS pos FROM total) WHERE pos > base AND {u('acc', 'pos', seed=seed)} < m / pos),
numbered AS (SELECT *, row_number() OVER (PARTITION BY setting, m ORDER BY pos) AS g FROM taken),
log AS (SELECT *, g - min(g) OVER (PARTITION BY {by}) + 1 AS idx, (floor({u('slot', 'g', seed=seed)} * m) + 1)::BIGINT AS slot FROM numbered),
thrown AS (SELECT {by}, slot, count(*) AS c, max(idx) AS idx, max(pos) AS pos FROM log GROUP BY ALL),
inserted AS (
  SELECT setting, m, e::INT AS epoch, base + (e - 1) * period + 1 AS first_pos, least(period, n - base - (e - 1) * period) AS n
  FROM (SELECT s.*, n, unnest(range(1, ((n - base + period - 1) // period) + 1)) AS e FROM settings s, total)),
touched AS (
  SELECT {by}, sum(c)::BIGINT AS c, count(*) AS survivors, count(DISTINCT (idx - 1) // 128) AS cand_blocks,
         count(DISTINCT (pos - first_pos) // 128) AS full_blocks, count(DISTINCT (slot - 1) // 128) AS slot_blocks
  FROM thrown JOIN inserted USING ({by}) GROUP BY ALL),
traffic AS (
  SELECT {by}, n, coalesce(c, 0) AS c, coalesce(survivors, 0) AS survivors, coalesce(cand_blocks, 0) AS cand_blocks,
         coalesce(full_blocks, 0) AS full_blocks, coalesce(slot_blocks, 0) AS slot_blocks
  FROM inserted LEFT JOIN touched USING ({by})),
io AS (
  SELECT {by}, 'immediate' AS method, 'online' AS phase, 0 AS seq_read, 0 AS seq_write, c AS rand_write, 0 AS rand_read FROM traffic UNION ALL
  SELECT {by}, 'full_log', 'online', 0, (n + 127) // 128, 1, 0 FROM traffic UNION ALL
  SELECT {by}, 'cand_log', 'online', 0, (c + 127) // 128, 1, 0 FROM traffic UNION ALL
  SELECT {by}, 'naive_full', 'refresh', (n + 127) // 128, 0, c, 0 FROM traffic UNION ALL
  SELECT {by}, 'naive_cand', 'refresh', (c + 127) // 128, 0, c, 0 FROM traffic UNION ALL
  SELECT {by}, 'array_unsorted', 'refresh', 0, slot_blocks, 0, survivors FROM traffic UNION ALL
  SELECT {by}, 'planned_cand', 'refresh', cand_blocks, slot_blocks, 0, 0 FROM traffic UNION ALL
  SELECT {by}, 'planned_full', 'refresh', full_blocks, slot_blocks, 0, 0 FROM traffic)"""


PARTS = """parts(strategy, method) AS (VALUES ('immediate', 'immediate'), ('full', 'full_log'), ('full', 'planned_full'),
  ('candidate', 'cand_log'), ('candidate', 'planned_cand'), ('naive_full', 'full_log'), ('naive_full', 'naive_full'),
  ('naive_candidate', 'cand_log'), ('naive_candidate', 'naive_cand'))"""


def strategies(source: str, by: str) -> str:
    """online, offline and total ms of each strategy."""
    def ms(phase: str) -> str:
        return f"""(sum(CASE WHEN phase = '{phase}' THEN seq_read ELSE 0 END) + sum(CASE WHEN phase = '{phase}' THEN seq_write ELSE 0 END))::BIGINT * {SEQ}
          + sum(CASE WHEN phase = '{phase}' THEN rand_read ELSE 0 END)::BIGINT * {RAND_READ} + sum(CASE WHEN phase = '{phase}' THEN rand_write ELSE 0 END)::BIGINT * {RAND_WRITE}"""

    return f"""
SELECT {by}, strategy AS method, round(online, 6) AS online_ms, round(offline, 6) AS offline_ms, round(online + offline, 6) AS total_ms
FROM (SELECT {by}, strategy, {ms('online')} AS online, {ms('refresh')} AS offline FROM {source} JOIN parts USING (method) GROUP BY {by}, strategy)"""
