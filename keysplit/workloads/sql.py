"""The same workloads as plain SQL, for the engine that checks ours."""

PKT_L = """pkt AS (
  SELECT CAST(l_orderkey * 7 + l_linenumber * 3 + l_partkey AS BIGINT) AS seq,
         CAST(date_diff('day', DATE '1995-01-01', CAST(l_shipdate AS DATE)) AS BIGINT) AS t,
         CAST(l_suppkey AS BIGINT) AS src, CAST(l_linenumber AS BIGINT) AS dst,
         CAST(CASE l_returnflag WHEN 'A' THEN 0 WHEN 'N' THEN 1 ELSE 2 END AS BIGINT) AS sport,
         CAST(CASE l_linestatus WHEN 'O' THEN 0 ELSE 1 END AS BIGINT) AS dport,
         CAST(1 AS BIGINT) << (CAST(l_quantity AS BIGINT) % 6) AS flags,
         CAST(l_quantity AS BIGINT) AS len
  FROM lineitem)"""

PKT_E = """pkt AS (
  SELECT CAST(event_id AS BIGINT) AS seq, ts, CAST(floor(epoch(ts)) AS BIGINT) AS t, CAST(user_id AS BIGINT) AS src, event_type AS dst,
         CAST(json_extract(props, '$.k') AS BIGINT) AS k,
         CAST(round(value * 100) AS BIGINT) AS len
  FROM events)"""

FLOW = "src, dst, sport, dport"


def on_l(body: str, *ctes: str) -> str:
    return "WITH " + ", ".join([PKT_L, *ctes]) + " " + body


def on_e(body: str, *ctes: str) -> str:
    return "WITH " + ", ".join([PKT_E, *ctes]) + " " + body


def slice_of(terms: list[str], m: int) -> str:
    """The portable split of integer terms, given in order of their attributes."""
    total = " + ".join(f"({t}) * {31**k}" for k, t in enumerate(terms))
    return f"CAST((((({total}) % 1048576) * 2654435761) % 1048576) * {m} // 1048576 AS BIGINT)"


COUNTS = "counts AS (SELECT t // 365 AS tb, src, dst, count(*) AS cnt FROM pkt GROUP BY ALL)"
PEAK = "peak AS (SELECT tb, src, max(cnt) AS max_cnt FROM counts GROUP BY ALL)"
SUCCESSION = "SELECT a.tb, a.src, a.max_cnt AS max_now, b.max_cnt AS max_before FROM peak a JOIN peak b ON a.src = b.src AND a.tb = b.tb + 1"
SUSPICIOUS = f"SELECT t // 1250 AS tb, {FLOW}, bit_or(flags) AS or_flags, count(*) AS n_packets, CAST(sum(len) AS BIGINT) AS n_bytes FROM pkt GROUP BY ALL HAVING bit_or(flags) = 59"
FLOWS = f"SELECT t // 1250 AS tb, {FLOW}, count(*) AS n_packets, CAST(sum(len) AS BIGINT) AS n_bytes, min(t) AS first_t, max(t) AS last_t, bit_or(flags) AS or_flags FROM pkt GROUP BY ALL"
SUBNET = "SELECT t // 365 AS tb, src & 65520 AS net, dst, count(*) AS n_packets, CAST(sum(len) AS BIGINT) AS n_bytes FROM pkt GROUP BY ALL"
RANKED = f"ranked AS (SELECT t // 365 AS tb, {FLOW}, t, row_number() OVER (PARTITION BY t // 365, {FLOW} ORDER BY t, seq, len) AS rn FROM pkt)"
JITTER = "SELECT a.tb, a.src, a.dst, a.sport, a.dport, CAST(a.rn AS INTEGER) AS rn, b.t - a.t AS delay FROM ranked a JOIN ranked b ON a.tb = b.tb AND a.src = b.src AND a.dst = b.dst AND a.sport = b.sport AND a.dport = b.dport AND b.rn = a.rn + 1"
BY_DST = "SELECT t // 365 AS tb, dst, count(*) AS n_packets, CAST(sum(len) AS BIGINT) AS n_bytes FROM pkt GROUP BY ALL"
RANKED_D = "ranked AS (SELECT t // 365 AS tb, src, sport, dport, t, row_number() OVER (PARTITION BY t // 365, src, sport, dport ORDER BY t, seq, len, dst, flags) AS rn FROM pkt)"
JITTER_D = "SELECT a.tb, a.src, a.sport, a.dport, CAST(a.rn AS INTEGER) AS rn, b.t - a.t AS delay FROM ranked a JOIN ranked b ON a.tb = b.tb AND a.src = b.src AND a.sport = b.sport AND a.dport = b.dport AND b.rn = a.rn + 1"
CONN = f"SELECT t // 1250 AS tb, {FLOW}, count(*) AS n_packets, CAST(sum(len) AS BIGINT) AS n_bytes FROM pkt GROUP BY ALL"
FANOUT = f"SELECT tb, src, dst, count(*) AS n_conn FROM (SELECT DISTINCT t // 1250 AS tb, {FLOW} FROM pkt) GROUP BY ALL"


def values(columns: list[str], rows: list[tuple]) -> str:
    """A literal relation, for results of analyses."""
    def lit(v: object) -> str:
        return "NULL" if v is None else ("'" + v.replace("'", "''") + "'") if isinstance(v, str) else ("true" if v else "false") if isinstance(v, bool) else f"CAST({v} AS DOUBLE)" if isinstance(v, float) else f"CAST({v} AS BIGINT)"

    body = ", ".join("(" + ", ".join(map(lit, r)) + ")" for r in rows)
    return f"SELECT * FROM (VALUES {body}) AS v({', '.join(columns)})"
