"""DuckDB SQL for the queries that SQL can express, put together from common table expressions."""

from __future__ import annotations


def dg(text: str) -> str:
    return f"(('0x' || substr(md5({text}), 1, 15))::BIGINT & 576460752303423487)"


def days(c: str) -> str:
    return f"datediff('day', DATE '1970-01-01', {c}::DATE)"


def mean(total: str, n: str) -> str:
    """total / n, half away from zero, in whole numbers as far as the sixth digit."""
    whole = f"((abs({total})::HUGEINT * 2000000 + {n}) // (2 * {n}))::DOUBLE"
    return f"(CASE WHEN {total} < 0 THEN -{whole} ELSE {whole} END / 1e6)"


K = "regexp_extract(props, '\"k\": *([0-9]+)', 1)::BIGINT"
P = "(SELECT count(*) FROM supplier)"
LINES = "l_shipdate, l_orderkey, l_linenumber, l_partkey, l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus"


def _trace(source: str, rank: str, marker: str, order: str, op: str, src: str, dst: str, time: str) -> str:
    return f"""
    SELECT rank, marker, row_number() OVER (PARTITION BY rank, marker ORDER BY {order}) AS seq, op, {dg('op')} AS site, src, dst,
           coalesce(time - lag(time) OVER (PARTITION BY rank ORDER BY marker, {order}), 0) AS dt
    FROM (SELECT *, ({rank})::BIGINT AS rank, ({marker})::BIGINT AS marker, {op} AS op, ({src})::BIGINT AS src, ({dst})::BIGINT AS dst, ({time})::BIGINT AS time FROM {source})"""


_QUARTER = lambda c: f"year({c}) * 4 + quarter({c})"
TRACES = {
    "f1": _trace("lineitem", "l_suppkey", "year(l_shipdate)", LINES, "l_returnflag || l_linestatus", "l_suppkey", f"l_partkey % {P}", days("l_shipdate")),
    "f2": _trace("lineitem", "l_suppkey", _QUARTER("l_shipdate"), LINES, "l_returnflag", "l_suppkey", f"l_partkey % {P}", days("l_shipdate")),
    "f3": _trace("events", "user_id", f"({days('ts')} - 3) // 5", "ts, event_id", "event_type", "user_id", K, "epoch_us(ts)"),
    "f4": _trace("(SELECT * FROM events JOIN customer ON user_id = c_custkey JOIN nation ON c_nationkey = n_nationkey)", "n_regionkey", days("ts"), "ts, event_id", "event_type", "user_id", K, "epoch_us(ts)"),
    "f5": _trace("(SELECT * FROM orders JOIN customer ON o_custkey = c_custkey)", "c_nationkey", _QUARTER("o_orderdate"), "o_orderdate, o_orderkey", "o_orderstatus || o_orderpriority", "o_custkey", "o_custkey % 25", days("o_orderdate")),
    "conv": _trace("conversations", "conv_id", "1", "turn", "role", "conv_id", "turn", "0"),
    "docs": f"SELECT doc_id AS rank, 1 AS marker, i AS seq, ls[i] AS op, {dg('ls[i]')} AS site, doc_id AS src, 0 AS dst, 0 AS dt FROM (SELECT doc_id, ls, unnest(range(1, len(ls) + 1)) AS i FROM (SELECT doc_id, string_split(coalesce(text, ''), chr(10)) AS ls FROM documents))",
}
_BRANCHES = "CASE WHEN l_shipdate < TIMESTAMP '1998-07-01' THEN 'first_' WHEN rank % 2 = 0 THEN 'then_' ELSE 'else_' END || l_returnflag"
TRACES["two_phase"] = f"SELECT rank, ({_QUARTER('l_shipdate')})::BIGINT AS marker, l_linenumber AS seq, {_BRANCHES} AS op, {dg(_BRANCHES)} AS site, l_suppkey AS src, l_partkey AS dst, 0 AS dt FROM (SELECT *, (l_suppkey % 4 + 4) % 4 AS rank FROM lineitem)"
_MACHINE = """
    SELECT marker, state, CASE WHEN state = 'AT' AND lag(state) OVER (ORDER BY marker) = 'L' THEN 'flush' WHEN state = 'AT' THEN 'trace' WHEN state = 'C' THEN 'cluster' ELSE 'silent' END AS action,
           sum((state = 'C')::INT) OVER (ORDER BY marker)::BIGINT AS epoch, run_len, false AS stale
    FROM (SELECT marker, run_len, CASE run_len WHEN 0 THEN 'AT' WHEN 1 THEN 'C' ELSE 'L' END AS state
          FROM (SELECT marker, row_number() OVER (PARTITION BY island ORDER BY marker) - 1 AS run_len
                FROM (SELECT marker, sum(miss) OVER (ORDER BY marker) AS island
                      FROM (SELECT marker, (n_changed > 0 OR row_number() OVER (ORDER BY marker) = 1)::INT AS miss FROM votes))))"""
_LISTING = """
    SELECT marker, n_changed, row_number() OVER (ORDER BY marker) AS i FROM votes"""
#: Parts in the order in which they build on each other; t is the trace.
PARTS = {
    "sites": "SELECT rank, marker, site, min(seq) AS seq, count(*) AS n, sum(src - rank) AS src, sum(dst - rank) AS dst FROM t GROUP BY ALL",
    "mod10": "SELECT rank, marker, bit_xor(site * (nth % 10 + 1)) AS path_sig FROM (SELECT *, row_number() OVER (PARTITION BY rank, marker ORDER BY seq) AS nth FROM sites) GROUP BY ALL",
    "canonical": "SELECT rank, marker, bit_xor(site * (nth % 10 + 1)) AS path_sig FROM (SELECT *, row_number() OVER (PARTITION BY rank, marker ORDER BY site) AS nth FROM sites) GROUP BY ALL",
    "triples": f"SELECT s.rank, s.marker, sum(n)::BIGINT AS n_raw, count(*) AS n_site, any_value(path_sig) AS path_sig, {mean('sum(src)', 'sum(n)')} AS src_sig, {mean('sum(dst)', 'sum(n)')} AS dst_sig FROM sites s JOIN canonical c ON s.rank = c.rank AND s.marker = c.marker GROUP BY s.rank, s.marker",
    "grid": "SELECT r.rank, m.marker, c.path_sig FROM (SELECT DISTINCT rank FROM canonical) r CROSS JOIN (SELECT DISTINCT marker FROM canonical) m LEFT JOIN canonical c ON c.rank = r.rank AND c.marker = m.marker",
    "changed": "SELECT rank, marker, path_sig, CASE WHEN row_number() OVER w > 1 AND path_sig IS NOT DISTINCT FROM lag(path_sig) OVER w THEN 0 ELSE 1 END AS changed FROM grid WINDOW w AS (PARTITION BY rank ORDER BY marker)",
    "votes": "SELECT marker, count(*) AS n_ranks, sum(changed)::BIGINT AS n_changed, count(*) FILTER (path_sig IS NULL) AS n_absent, count(DISTINCT path_sig) AS n_paths FROM changed GROUP BY marker",
    "phases": _MACHINE,
    "keyed": "SELECT t.*, epoch FROM triples t JOIN phases USING (marker) WHERE state = 'C'",
    "cands": "SELECT epoch, path_sig, src_sig, dst_sig, min(rank) AS lead, count(*) AS size FROM keyed GROUP BY ALL",
    "groups": "SELECT epoch, path_sig, count(*) AS size, min(rank) AS lead FROM keyed GROUP BY ALL",
    "spans": "SELECT marker, coalesce(lag(state) OVER (ORDER BY marker) = 'L', false) AS quiet, coalesce(lag(epoch) OVER (ORDER BY marker), 0) AS epoch FROM phases",
    "kept": "SELECT t.*, s.epoch FROM t JOIN spans s USING (marker) WHERE NOT quiet OR EXISTS (SELECT 1 FROM groups g WHERE g.epoch = s.epoch AND g.lead = t.rank)",
    "lead_events": "SELECT t.*, g.epoch, g.size, g.path_sig FROM t JOIN groups g ON g.lead = t.rank AND g.epoch = 1",
}


def sql(name: str, final: str, upto: str | None = None, extra: str = "") -> str:
    """WITH the trace `name`, the parts up to `upto`, and more expressions, then the final statement."""
    parts = [f"t AS ({TRACES[name]})"]
    if upto:
        for part, text in PARTS.items():
            parts.append(f"{part} AS ({text})")
            if part == upto:
                break
    return "WITH RECURSIVE " + ",\n".join(parts) + (",\n" + extra if extra else "") + "\n" + final


def _quota(k: int, mode: str = "spread") -> str:
    extra = "(row_number() OVER (PARTITION BY epoch ORDER BY size DESC, path_sig) <= grown - share * paths)::BIGINT" if mode == "spread" else "0"
    return f"SELECT epoch, path_sig, size, (share + {extra})::BIGINT AS quota FROM (SELECT *, grown // paths AS share FROM (SELECT *, greatest({k}, paths) AS grown FROM (SELECT epoch, path_sig, size, count(*) OVER (PARTITION BY epoch) AS paths FROM groups)))"


def _random(k: int, seed: int = 0) -> str:
    return f"SELECT epoch, path_sig, src_sig, dst_sig, lead, size FROM (SELECT c.*, quota, row_number() OVER (PARTITION BY c.epoch, c.path_sig ORDER BY md5(lead::VARCHAR || '|{seed}'), lead) AS i FROM cands c JOIN ({_quota(k)}) q ON q.epoch = c.epoch AND q.path_sig = c.path_sig) WHERE i <= quota"


def _apart(a: str, b: str) -> str:
    return f"round(abs({a}.src_sig - {b}.src_sig) + abs({a}.dst_sig - {b}.dst_sig), 6)"


_GAP = lambda a, b: f"abs({a}.src_sig - {b}.src_sig) + abs({a}.dst_sig - {b}.dst_sig)"
_FARTHEST = f"""
q AS ({_quota(3)}),
one AS (SELECT c.* FROM cands c JOIN (SELECT epoch, path_sig, min(lead) AS lead FROM cands GROUP BY ALL) m USING (epoch, path_sig, lead)),
g2 AS (SELECT c.*, {_GAP('c', 'o')} AS gap FROM cands c JOIN one o ON c.epoch = o.epoch AND c.path_sig = o.path_sig WHERE c.lead <> o.lead),
two AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY epoch, path_sig ORDER BY gap DESC, lead) AS i FROM g2) WHERE i = 1),
g3 AS (SELECT c.*, least(c.gap, {_GAP('c', 'w')}) AS gap3 FROM g2 c JOIN two w ON c.epoch = w.epoch AND c.path_sig = w.path_sig WHERE c.lead <> w.lead),
three AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY epoch, path_sig ORDER BY gap3 DESC, lead) AS i FROM g3) WHERE i = 1)"""
#: Runs (start, n) of consecutive ranks within a key, and their text.
_ISLANDS = lambda rows, key: f"SELECT {key}, min(rank) AS start, count(*) AS n FROM (SELECT *, rank - row_number() OVER (PARTITION BY {key} ORDER BY rank) AS island FROM {rows}) GROUP BY {key}, island"
_LIST_TEXT = "string_agg(start || ':' || n, ',' ORDER BY start)"
_C = "epoch, path_sig, src_sig, dst_sig, lead, size"
_RUNS = """
runs AS (SELECT rank, marker, site, op, min(seq) AS began, count(*) AS reps
         FROM (SELECT *, row_number() OVER (PARTITION BY rank, marker ORDER BY seq) - row_number() OVER (PARTITION BY rank, marker, site ORDER BY seq) AS island FROM t)
         GROUP BY rank, marker, site, op, island),
rle AS (SELECT rank, marker, row_number() OVER (PARTITION BY rank, marker ORDER BY began) AS pos, site, op, reps FROM runs)"""
_FORMS = _RUNS + """,
forms AS (SELECT rank, md5(string_agg('0|' || reps || '|' || site, ';' ORDER BY pos)) AS digest, count(*) AS n FROM rle GROUP BY rank),
shared AS (SELECT digest, any_value(n) AS n, min(rank) AS first, count(*) AS size FROM forms GROUP BY digest)"""
_LEVELS = lambda c: f"(CASE WHEN {c} <= 1 THEN 0 ELSE ceil(round(ln({c}) / ln(2), 9)) END)::BIGINT"
_HIST = "SELECT rank, marker, site, least(greatest(dt // 8 + 1, 0), 9)::BIGINT AS bin, count(*) AS n, sum(dt)::BIGINT AS total FROM t GROUP BY ALL"
_LEAD_TIME = "SELECT epoch, lead, any_value(size) AS size, sum(dt) AS t, count(*) AS n FROM (SELECT *, rank AS lead FROM lead_events) GROUP BY epoch, lead"
_ACC = lambda t, u: f"CASE WHEN {t} <> 0 THEN round(1 - abs({t} - {u}) / {t}, 6) END"
#: Ranks that have lines where orders are dealt out, sites of the lines at three grains, and their intervals by calendar units.
_DEALT = "SELECT count(DISTINCT rank % size) AS p FROM (SELECT DISTINCT (l_orderkey % 1024 + 1024) % 1024 AS rank FROM lineitem), (SELECT (4 ** i)::BIGINT AS size FROM range(2, 6) s(i)) GROUP BY size"
_LINE_SITES = "SELECT unnest([0, 1, 2]) AS grain, unnest([count(DISTINCT kind), count(DISTINCT kind || '|' || l_linenumber), count(DISTINCT kind || '|' || l_quantity)]) AS n FROM (SELECT *, l_returnflag || l_linestatus AS kind FROM lineitem)"
_LINE_MARKERS = "SELECT count(DISTINCT year(l_shipdate)) AS years, count(DISTINCT year(l_shipdate) * 4 + quarter(l_shipdate)) AS quarters, count(DISTINCT date_trunc('week', l_shipdate)) AS weeks FROM lineitem"
#: An online run with one lead for each path, where all ranks share one path at each clustering and none is flushed: segments, leads and what these traced.
_END = dg("'end_call'")
_ONE_LEAD = f"""
pend AS (SELECT max(marker) + 1 AS marker, max(epoch) + 1 AS epoch FROM phases),
seg AS (SELECT marker, action, 1 + coalesce(sum((action IN ('cluster', 'flush'))::INT) OVER (ORDER BY marker ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS segment,
               epoch FROM (SELECT marker, action, epoch FROM phases UNION ALL SELECT marker, 'final', epoch FROM pend)),
closing AS (SELECT segment, arg_max(epoch, marker) AS epoch FROM seg GROUP BY segment),
every AS (SELECT rank, marker, seq, op, site, dst - rank AS peer, dt FROM t UNION ALL SELECT rank, marker, 1, 'end_call', {_END}, 0, 0 FROM (SELECT DISTINCT rank FROM t), pend),
lead_of AS (SELECT min(rank) AS lead, count(DISTINCT rank) AS n_ranks FROM t),
traced AS (SELECT e.*, s.segment, c.epoch, l.n_ranks FROM every e JOIN lead_of l ON l.lead = e.rank JOIN seg s ON s.marker = e.marker JOIN closing c ON c.segment = s.segment),
steps AS (SELECT segment, epoch, rank AS lead, n_ranks, site, min(op) AS op, count(*) AS reps, CASE WHEN min(peer) = max(peer) THEN min(peer) END AS peer FROM traced GROUP BY ALL),
bins AS (SELECT segment, site, CASE WHEN dt > 0 THEN length(bin(dt)) ELSE 0 END AS b, count(*) * n_ranks AS n, sum(dt) * n_ranks AS total FROM traced GROUP BY segment, site, b, n_ranks),
hists AS (SELECT segment, site, string_agg(b || ':' || n || ':' || total::BIGINT, ',' ORDER BY b) AS hist FROM bins GROUP BY segment, site)"""
_SITE_TIMES = "SELECT n_ranks, count(*) AS n, sum(dt) AS total FROM traced GROUP BY n_ranks, segment, site"
_STEPS = "SELECT *, row_number() OVER (PARTITION BY segment ORDER BY site) AS pos FROM steps"
_EVERYBODY = "(SELECT min(rank) || ':' || count(DISTINCT rank) FROM t)"
_COUNTS = "count(*) AS markers, count(*) FILTER (state = 'C') AS c, count(*) FILTER (state = 'L') AS l, count(*) FILTER (state = 'AT') AS \"at\", count(*) FILTER (action = 'flush') AS flushes, round(count(*) FILTER (state = 'L') / count(*), 6) AS lead_share"
_PATHS = "SELECT marker, max(n_site) AS n FROM triples GROUP BY marker"
_ENDS = "(SELECT DISTINCT rank, site FROM t WHERE marker = (SELECT min(marker) FROM t))", "(SELECT DISTINCT rank, site FROM t WHERE marker = (SELECT max(marker) FROM t))"
_STACKS = "f AS (SELECT p_partkey AS rank, fs, unnest(range(1, len(fs) + 1)) AS i FROM (SELECT p_partkey, list_append(string_split(p_type, ' '), p_brand) AS fs FROM part))"
_PARAMS = f"p AS (SELECT {dg('event_type')} AS site, {K} AS k FROM events), pp AS (SELECT site, 'k' AS key, k AS value FROM p UNION ALL SELECT site, 'bucket', k % 4 FROM p)"
_COVER = lambda a, b: f"SELECT count(*) AS sites, count(*) FILTER (site IN (SELECT site FROM {b})) AS covered, round(count(*) FILTER (site IN (SELECT site FROM {b})) / count(*), 6) AS coverage FROM (SELECT DISTINCT site FROM {a})"


def _program(markers: int, warmup: int, paths: int, ranks: str, name: str) -> str:
    """State counts of a program from its intervals' kinds alone: warm-up intervals each show a path of their own, the others one."""
    return f"""SELECT {_COUNTS}, {ranks} AS ranks, {paths} AS paths, '{name}' AS program FROM ({_machine_of(f"SELECT m AS marker, CASE WHEN m <= {warmup} THEN m ELSE 0 END AS kind FROM range(1, {markers + 1}) r(m)")})"""


def _machine_of(kinds: str) -> str:
    votes = f"(SELECT marker, (kind IS DISTINCT FROM lag(kind) OVER (ORDER BY marker))::INT AS n_changed FROM ({kinds}))"
    return _MACHINE.replace("FROM votes", f"FROM {votes}")


_SQUARE = "(SELECT floor(sqrt(least(count(*), 1024)))::BIGINT * floor(sqrt(least(count(*), 1024)))::BIGINT FROM customer)"
_MARKERS = {"bt": (10, 0, 3), "lu": (15, 2, 9), "sp": (25, 2, 3), "ocean": (20, 2, 3), "wavefront": (10, 1, 9), "lu_weak": (10, 0, 9), "farm_126": (9, 1, 2), "farm_251": (9, 1, 2), "farm_501": (9, 1, 2), "farm_1001": (9, 1, 2)}


def _table2(name: str) -> str:
    markers, warmup, paths = _MARKERS[name]
    ranks = f"(SELECT least(count(*), {name.split('_')[1]}) FROM customer)" if name.startswith("farm") else _SQUARE
    return _program(markers, warmup, paths, ranks, name)


def _counts_of(kinds: str, columns: str, head: str = "") -> str:
    return f"SELECT {head}{columns} FROM (SELECT {_COUNTS} FROM ({_machine_of(kinds)}))"


def _same(n: int) -> str:
    return f"SELECT m AS marker, 0 AS kind FROM range(1, {n + 1}) r(m)"


def _barriers(r: int) -> str:
    last = 10 * (30 if r == 30 else r - 1)
    return f"SELECT m AS marker, CASE WHEN m % 10 = 0 AND m <= {last} THEN 1 ELSE 0 END AS kind FROM range(1, 301) r(m)"


_WINDOW = lambda width, slide, start: f"""SELECT user_id AS rank, w::BIGINT AS marker, bit_xor(site) AS path_sig, sum(c)::BIGINT AS n
FROM (SELECT user_id, w, {dg('event_type')} AS site, count(*) AS c
      FROM (SELECT user_id, event_type, {start} + {slide} * (floor((d - {start}) / {slide}) - j) AS w, d FROM (SELECT *, {days('ts')} AS d FROM events), range(0, {width // slide}) r(j))
      WHERE w <= d AND d < w + {width} GROUP BY ALL) GROUP BY ALL"""  # noqa: E731

_LIST = f"""
v AS (SELECT marker, n_changed, row_number() OVER (ORDER BY marker) AS i FROM votes),
r AS (
  SELECT i, marker, 'AT' AS state, 'trace' AS action, 0::BIGINT AS epoch, 0::BIGINT AS run_len, false AS stale, true AS arm, false AS lead_on, false AS flushed FROM v WHERE i = 1
  UNION ALL
  SELECT v.i, v.marker,
         CASE WHEN n_changed = 0 AND arm THEN 'C' WHEN n_changed > 0 AND lead_on THEN 'L' ELSE 'AT' END,
         CASE WHEN n_changed = 0 AND arm THEN 'cluster' WHEN n_changed = 0 THEN 'silent' WHEN lead_on THEN 'flush' ELSE 'trace' END,
         epoch + (n_changed = 0 AND arm)::BIGINT, CASE WHEN n_changed = 0 THEN run_len + 1 ELSE 0 END, n_changed = 0 AND NOT arm AND flushed,
         CASE WHEN n_changed = 0 THEN false WHEN lead_on THEN arm ELSE true END,
         CASE WHEN n_changed = 0 AND NOT arm THEN true WHEN n_changed > 0 THEN false ELSE lead_on END,
         CASE WHEN n_changed = 0 AND arm THEN false ELSE flushed OR (n_changed > 0 AND lead_on) END
  FROM r JOIN v ON v.i = r.i + 1)"""
_PH = "marker, state, action, epoch, run_len, stale"

ORACLES: dict[str, str] = {
    "stack_sig": f"WITH {_STACKS} SELECT rank, bit_xor({dg('fs[i]')}) AS sig FROM f GROUP BY rank",
    "stack_sig_depth": f"WITH {_STACKS} SELECT rank, bit_xor({dg('(i - 1)::VARCHAR || chr(124) || fs[i]')}) AS sig FROM f GROUP BY rank",
    "path_sig_mod10": sql("f1", "SELECT * FROM mod10", "mod10"),
    "path_sig_plain": sql("f1", "SELECT rank, marker, bit_xor(site) AS path_sig FROM sites GROUP BY ALL", "sites"),
    "path_sig_canonical": sql("f1", "SELECT * FROM canonical", "canonical"),
    "path_sig_raw": sql("f1", "SELECT rank, marker, bit_xor(site * (seq % 10 + 1)) AS path_sig FROM t GROUP BY ALL"),
    "path_sig_guard": sql("f1", "SELECT m.*, n_events, site_sum FROM mod10 m JOIN (SELECT rank, marker, sum(n)::BIGINT AS n_events, (sum((site % 1000003) * n) % 1000003)::BIGINT AS site_sum FROM sites GROUP BY ALL) USING (rank, marker)", "mod10"),
    "cancel_demo": f"SELECT {dg('r_name')} AS site, 0 AS path_sig, 2 AS n_events FROM region",
    "endpoint_sig": sql("f1", f"SELECT rank, marker, {mean('sum(src - rank)', 'count(*)')} AS src_sig, {mean('sum(dst - rank)', 'count(*)')} AS dst_sig FROM t GROUP BY ALL"),
    "endpoint_sig_split": sql("f1", f"SELECT rank, marker, {mean('sum(src - rank)', 'count(*)')} AS src_sig, {mean('sum(dst - rank)', 'count(*)')} AS dst_sig FROM t GROUP BY ALL"),
    "interval_sigs": sql("f2", "SELECT * FROM triples", "triples"),
    "interval_sigs_params": sql("f1", f"SELECT t.*, param_sig FROM triples t JOIN (SELECT rank, marker, bit_xor({dg("site || '|' || src || '|' || dst")}) AS param_sig FROM (SELECT DISTINCT rank, marker, site, src - rank AS src, dst - rank AS dst FROM t) GROUP BY ALL) p ON p.rank = t.rank AND p.marker = t.marker", "triples"),
    "program_overhead": f"SELECT n, p, m AS markers, m * (n + 2 * lp) + n * lp + 4 * n * n AS online, n + n * lp + 2 * n * n AS finalize_only, n * n * lp AS unclustered, m * p * (n + 2) + n * p + 4 * n * n AS online_total, n * n * greatest(p - 1, 0) AS unclustered_total FROM ({_LINE_SITES}) c, (SELECT p, {_LEVELS('p')} AS lp FROM ({_DEALT})) a, (SELECT unnest([years, weeks]) AS m FROM ({_LINE_MARKERS})) b",
    "marker_suggest": f"SELECT 'year' AS candidate, (SELECT round(avg((state = 'L')::INT), 6) FROM ({sql('f1', 'SELECT * FROM phases', 'phases')})) AS lead_share UNION ALL SELECT 'quarter', (SELECT round(avg((state = 'L')::INT), 6) FROM ({sql('f2', 'SELECT * FROM phases', 'phases')}))",
    "relative_peer": sql("f1", f"SELECT rank, marker, seq, dst, ((dst - rank) % {P} + {P}) % {P} AS relative, dst AS back FROM t"),
    "marker_calendar": f"SELECT {_QUARTER('o_orderdate')} AS marker, count(*) AS n, count(DISTINCT o_custkey) AS ranks FROM orders GROUP BY 1",
    "marker_barrier": "SELECT rank, marker, count(*) AS n FROM (SELECT user_id AS rank, 1 + coalesce(sum((event_type = 'purchase')::INT) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS marker FROM events) GROUP BY ALL",
    "marker_stride": sql("f2", "SELECT rank, ((marker - (SELECT min(marker) FROM t)) // 4 + 1)::BIGINT AS marker, count(*) AS n FROM t GROUP BY ALL"),
    "param_filter": f"WITH {_PARAMS} SELECT site, key, value, count(*) AS n FROM pp WHERE (site, key) NOT IN (SELECT (site, key) FROM pp GROUP BY site, key HAVING count(DISTINCT value) > 10) GROUP BY ALL",
    "json_params": f"WITH {_PARAMS} SELECT site, key, count(DISTINCT value) AS n_values FROM pp GROUP BY ALL",
    "path_count": sql("f2", "SELECT marker, count(DISTINCT path_sig) AS n_paths FROM canonical GROUP BY marker", "canonical"),
    "path_changed": sql("f2", "SELECT * FROM changed", "changed"),
    "votes": sql("f2", "SELECT * FROM votes", "votes"),
    "votes_grid": sql("f2", "SELECT * FROM votes", "votes"),
    "phases_narrative": sql("f1", "SELECT * FROM phases", "phases"),
    "phases_listing": sql("f2", f"SELECT {_PH} FROM r", "votes", _LIST),
    "phase_counts": sql("f2", f"SELECT {_COUNTS} FROM phases", "phases"),
    "phase_epochs": sql("f2", "SELECT marker, state, action, epoch, 1 + coalesce(sum((action IN ('cluster', 'flush'))::INT) OVER (ORDER BY marker ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS segment FROM phases", "phases"),
    "retained_events": sql("f2", "SELECT rank, marker, count(*) AS n FROM kept GROUP BY ALL", "kept"),
    "retained_quiet_c": sql("f2", "SELECT rank, marker, count(*) AS n FROM kept GROUP BY ALL", "kept").replace("= 'L', false) AS quiet", "IN ('C', 'L'), false) AS quiet"),
    "path_groups": sql("f2", f"SELECT epoch, path_sig, sum(n)::BIGINT AS size, min(start) AS first, {_LIST_TEXT} AS ranks FROM ({_ISLANDS('keyed', 'epoch, path_sig')}) GROUP BY epoch, path_sig", "keyed"),
    "lead_quota": sql("f2", _quota(9), "groups"),
    "lead_quota_floor": sql("f2", _quota(9, "floor"), "groups"),
    "topk_farthest": sql("f1", " UNION ALL ".join(f"SELECT {', '.join('x.' + c for c in _C.split(', '))} FROM {x} x JOIN q ON q.epoch = x.epoch AND q.path_sig = x.path_sig WHERE quota >= {i}" for i, x in ((1, "one"), (2, "two"), (3, "three"))), "groups", _FARTHEST),
    "topk_random": sql("f1", _random(3), "groups"),
    "flat_topk": sql("f2", _random(9, 7), "groups"),
    "dist_matrix": sql("f1", f"SELECT a.epoch, a.path_sig, a.lead AS a, b.lead AS b, {_apart('a', 'b')} AS dist FROM cands a JOIN cands b ON a.epoch = b.epoch AND a.path_sig = b.path_sig AND a.lead // 18 = b.lead // 18 AND a.lead < b.lead", "cands"),
    "assign_nearest": sql("f1", f"SELECT epoch, path_sig, cand, lead, dist FROM (SELECT c.epoch, c.path_sig, c.lead AS cand, l.lead, {_apart('c', 'l')} AS dist, row_number() OVER (PARTITION BY c.epoch, c.path_sig, c.lead ORDER BY {_apart('c', 'l')}, l.lead) AS i FROM cands c JOIN ({_random(3)}) l ON c.epoch = l.epoch AND c.path_sig = l.path_sig) WHERE i = 1", "groups"),
    "tree_depth": sql("f2", f"SELECT epoch, candidates, (1 + {_LEVELS('(last // 18 + 1)')})::BIGINT AS depth FROM (SELECT epoch, count(*) AS candidates, max(lead) AS last FROM cands GROUP BY epoch)", "cands"),
    "lead_table": sql("f2", f"SELECT epoch, min(start) AS lead, sum(n)::BIGINT AS size, {_LIST_TEXT} AS ranks FROM ({_ISLANDS('keyed', 'epoch, path_sig, src_sig, dst_sig')}) GROUP BY epoch, path_sig, src_sig, dst_sig", "keyed"),
    "lead_coverage": "SELECT 0 AS uncovered",
    "rle": sql("f2", "SELECT * FROM rle", None, _RUNS),
    "rle_roundtrip": sql("f2", "SELECT rank, marker, seq, site FROM t"),
    "period_rsd": sql("conv", "SELECT rank, marker, min(seq) - 2 AS start, (count(*) + 2) // 2 AS reps, count(*) + 2 AS length FROM (SELECT *, sum((NOT same)::INT) OVER (PARTITION BY rank, marker ORDER BY seq) AS island FROM (SELECT *, coalesce(site = lag(site, 2) OVER (PARTITION BY rank, marker ORDER BY seq), false) AS same FROM t)) WHERE same GROUP BY rank, marker, island"),
    "prsd_roundtrip": sql("conv", "SELECT rank, marker, seq, site FROM t"),
    "rsd_ratio": sql("f2", "SELECT rank, marker, n_raw, n_runs, n_site, round(n_runs / n_raw, 6) AS ratio FROM (SELECT rank, marker, count(*) AS n_raw, count(DISTINCT site) AS n_site FROM t GROUP BY ALL) JOIN (SELECT rank, marker, count(*) AS n_runs FROM rle GROUP BY ALL) USING (rank, marker)", None, _RUNS),
    "delta_hist": sql("f1", _HIST),
    "merge_exact": sql("conv", "SELECT digest, n, first, size FROM shared", None, _FORMS),
    "merge_tree_counts": sql("conv", f"SELECT sum(size)::BIGINT AS ranks, count(*) AS forms, {_LEVELS('sum(size)')} AS rank_rounds, {_LEVELS('count(*)')} AS form_rounds FROM shared", None, _FORMS),
    "online_fold": sql("f2", "SELECT min(marker) AS segment, gseg, count(*) AS times FROM (SELECT marker, sum(new) OVER (ORDER BY marker)::BIGINT AS gseg FROM (SELECT marker, (path_sig IS DISTINCT FROM lag(path_sig) OVER (ORDER BY marker) OR row_number() OVER (ORDER BY marker) = 1)::INT AS new FROM (SELECT marker, arg_min(path_sig, rank) AS path_sig FROM canonical GROUP BY marker))) GROUP BY gseg", "canonical"),
    "delta_across_marker": sql("f2", "SELECT rank, marker, dt FROM t WHERE seq = 1"),
    "online_steady": sql("f1", f"SELECT segment AS gseg, 1 AS times, segment, epoch, pos, 0 AS depth, reps, reps AS mult, site, op, peer, lead::VARCHAR AS leads, n_ranks, {_EVERYBODY} AS ranks, hist FROM ({_STEPS}) JOIN hists USING (segment, site)", "phases", _ONE_LEAD),
    "lead_merge": sql("f1", f"SELECT segment, epoch, pos, 0 AS depth, reps, reps AS mult, site, n_ranks, {_EVERYBODY} AS ranks FROM ({_STEPS})", "phases", _ONE_LEAD),
    "final_step": sql("f1", f"SELECT p.marker, 'F' AS state, 'final' AS action, p.epoch, l.lead, l.n_ranks AS size, {_EVERYBODY} AS ranks, (SELECT count(*) FROM traced WHERE epoch = p.epoch) AS events, 1 AS end_calls FROM pend p, lead_of l", "phases", _ONE_LEAD),
    "ranklist_1d": sql("f2", "SELECT marker, path_sig, min(rank) AS start, count(*) AS n, (count(*) > 1)::BIGINT AS stride FROM (SELECT *, rank - row_number() OVER (PARTITION BY marker, path_sig ORDER BY rank) AS island FROM canonical) GROUP BY marker, path_sig, island", "canonical"),
    "ranklist_roundtrip": sql("f2", "SELECT marker, path_sig, rank FROM canonical", "canonical"),
    "finalize_only": sql("f2", f"SELECT path_sig, param_sig, count(*) AS size, min(rank) AS first FROM (SELECT rank, bit_xor(site * (nth % 10 + 1)) AS path_sig FROM (SELECT *, row_number() OVER (PARTITION BY rank ORDER BY site) AS nth FROM (SELECT DISTINCT rank, site FROM t)) GROUP BY rank) JOIN (SELECT rank, bit_xor({dg("site || '|' || src || '|' || dst")}) AS param_sig FROM (SELECT DISTINCT rank, site, src - rank AS src, dst - rank AS dst FROM t) GROUP BY rank) USING (rank) GROUP BY ALL"),
    "app_time": sql("f1", "SELECT sum(t)::BIGINT AS total, max(t)::BIGINT AS longest, sum(n)::BIGINT AS events FROM (SELECT rank, sum(dt) AS t, count(*) AS n FROM t GROUP BY rank)"),
    "op_profile": sql("f1", "SELECT op, count(*) AS n, count(DISTINCT rank) AS ranks, sum(dt)::BIGINT AS total, round(avg(dt), 6) AS mean FROM t GROUP BY op"),
    "raw_trace": sql("f1", "SELECT * FROM t"),
    "replay_time_app": sql("f1", "SELECT rank, sum(dt)::BIGINT AS t, count(*) AS n FROM t GROUP BY rank"),
    "replay_time_lead": sql("f1", f"SELECT sum(t * size)::BIGINT AS total, sum(longest)::BIGINT AS longest, sum(n * size)::BIGINT AS events FROM (SELECT *, CASE WHEN row_number() OVER (PARTITION BY epoch ORDER BY t DESC) = 1 THEN t ELSE 0 END AS longest FROM ({_LEAD_TIME}))", "lead_events"),
    "replay_accuracy": sql("f1", f"SELECT app, app AS unclustered, online, events, {_ACC('app', 'online')} AS accuracy, {_ACC('app', 'online')} AS accuracy_app FROM (SELECT (SELECT sum(dt)::BIGINT FROM t) AS app, (SELECT sum(total * n_ranks)::BIGINT FROM ({_SITE_TIMES})) AS online, (SELECT sum(n * n_ranks)::BIGINT FROM ({_SITE_TIMES})) AS events)", "phases", _ONE_LEAD),
    "replay_peers": sql("f1", f"SELECT m.rank, e.marker, e.seq, e.site, ((m.rank + (((e.dst - e.src) % {P} + {P}) % {P})) % {P} + {P}) % {P} AS peer FROM lead_events e JOIN (SELECT * FROM keyed WHERE epoch = 1) m ON m.path_sig = e.path_sig", "lead_events"),
    "replay_time_hist": sql("f1", f"SELECT round(sum(round(total / n, 6) * n), 3) AS total FROM ({_HIST})"),
    "coverage": sql("f2", _COVER("t", "kept"), "kept"),
    "count_error": sql("f1", "SELECT op, coalesce(true_n, 0) AS true_n, coalesce(kept_n, 0)::BIGINT AS kept_n, CASE WHEN coalesce(true_n, 0) <> 0 THEN round(abs(coalesce(true_n, 0) - coalesce(kept_n, 0)) / true_n, 6) END AS error FROM (SELECT op, count(*) AS true_n FROM t GROUP BY op) FULL JOIN (SELECT op, sum(size) AS kept_n FROM lead_events GROUP BY op) USING (op)", "lead_events"),
    "lead_share": sql("f4", f"SELECT c.*, r.ranks, greatest(r.ranks - greatest(3, r.paths), 0) * c.l AS idle FROM (SELECT {_COUNTS} FROM phases) c, (SELECT count(DISTINCT rank) AS ranks, count(DISTINCT path_sig) AS paths FROM canonical) r", "phases"),
    "cost_model": sql("f2", f"SELECT state, count(*) AS markers, sum(n)::BIGINT AS signature, sum(2 * lp)::BIGINT AS vote, sum(CASE WHEN action = 'cluster' THEN n * lp ELSE 0 END)::BIGINT AS clustering, sum(CASE WHEN action IN ('cluster', 'flush') THEN n * n * 4 ELSE 0 END)::BIGINT AS merge FROM (SELECT CASE WHEN action = 'flush' THEN 'flush' ELSE state END AS state, action, n, {_LEVELS(P)} AS lp FROM phases JOIN ({_PATHS}) USING (marker)) GROUP BY state", "phases"),
    "merge_ops": f"SELECT p, n * n * greatest(p - 1, 0) AS unclustered, n * n * 8 AS leads, n * n * {_LEVELS('p')} AS unclustered_depth, n * n * 4 AS leads_depth FROM ({_DEALT}), ({_LINE_SITES}) WHERE grain = 0",
    "space_by_rank": sql("f1", "SELECT rank, state, count(*) AS events, count(*) * 48 AS bytes FROM kept JOIN phases USING (marker) GROUP BY ALL", "kept"),
    "space_ratio": sql("f1", "SELECT b * 48 AS baseline_bytes, k * 48 AS online_bytes, CASE WHEN b > 0 THEN round(k / b, 6) END AS ratio FROM (SELECT (SELECT count(*) FROM t) AS b, (SELECT count(*) FROM kept) AS k)", "kept"),
    "repeat_stats": sql("f1", "SELECT op, count(*) AS n, round(avg(t), 6) AS mean, round(100 * stddev_samp(t) / avg(t), 6) AS deviation_pct FROM (SELECT op, marker, sum(dt)::DOUBLE AS t FROM t GROUP BY ALL) GROUP BY op"),
    "asymptotic": f"SELECT n, p, k, r, n AS signature, round(log2(p), 6) AS vote, round(n * log2(p), 6) AS clustering, k ** 3 AS node, round(n * n * log2(p), 6) AS unclustered, round(n * n * log2(k), 6) AS finalize_only, round(r * n * n * log2(k), 6) AS online FROM (SELECT n FROM ({_LINE_SITES}) WHERE grain < 2) a, ({_DEALT}) b, (VALUES (3), (9)) c(k), (SELECT unnest([1, greatest(quarters // 2, 1)]) AS r FROM ({_LINE_MARKERS})) d",
    "w1_steady": sql("f1", "SELECT * FROM phases", "phases"),
    "w2_phased": sql("f2", "SELECT * FROM phases", "phases"),
    "w3_restless": sql("f3", "SELECT * FROM phases", "phases"),
    "w4_long_lead": sql("f4", "SELECT * FROM phases", "phases"),
    "w5_end_flush": sql("f5", "SELECT * FROM phases", "phases"),
    "w7_copies": sql("docs", "SELECT path_sig, n_events, site_sum, count(*) AS documents, min(rank) AS first FROM (SELECT rank, bit_xor(site * (seq % 10 + 1)) AS path_sig, count(*) AS n_events, (sum(site % 1000003) % 1000003)::BIGINT AS site_sum FROM t GROUP BY rank) GROUP BY path_sig, n_events, site_sum HAVING count(*) > 1"),
    "w10_classes": f"WITH groups AS (SELECT 1 AS epoch, {dg('lang || quality::VARCHAR')} AS path_sig, count(*) AS size FROM labels JOIN documents USING (doc_id) GROUP BY lang, quality) " + _quota(20),
    "w11_passages": "WITH a AS (SELECT DISTINCT unnest(string_split(coalesce(text, ''), chr(10))) AS site FROM benchmark), b AS (SELECT DISTINCT unnest(string_split(coalesce(text, ''), chr(10))) AS site FROM documents) " + _COVER("a WHERE trim(site, ' ') <> ''", "b"),
    "w20_bt": _table2("bt"), "w21_lu": _table2("lu"), "w22_sp": _table2("sp"), "w23_ocean": _table2("ocean"), "w24_wavefront": _table2("wavefront"), "w25_lu_weak": _table2("lu_weak"),
    "w26_farm": " UNION ALL ".join(f"({_table2(n)})" for n in ("farm_126", "farm_251", "farm_501", "farm_1001")),
    "w27_strong": " UNION ALL ".join(f"({_counts_of(f'SELECT m AS marker, CASE WHEN m <= {w} THEN m ELSE 0 END AS kind FROM range(1, {m + 1}) r(m)', 'c, l, "at"', f'{chr(39)}{n}{chr(39)} AS program, {p} AS p, ')} WHERE {p} <= (SELECT count(*) FROM customer))" for n, (m, w, _) in list(_MARKERS.items())[:3] for p in (16, 64, 256, 1024)),
    "sweep_markers": " UNION ALL ".join(f"({_counts_of(_same(300 // s), 'markers, c, l, "at"', f'{s} AS stride, ')})" for s in (300, 100, 20, 5, 1)),
    "sweep_recluster": " UNION ALL ".join(f"({_counts_of(_barriers(r), 'markers, c, l, "at", flushes', f'{r} AS r, ')})" for r in (1, 2, 10, 30)),
    "w29a_alternating": f"SELECT {_COUNTS} FROM ({_machine_of('SELECT m AS marker, ((m - 1) // 2) % 2 AS kind FROM range(1, 301) r(m)')})",
    "w23_filter": f"SELECT *, true AS filtered FROM (SELECT {_COUNTS} FROM ({_machine_of('SELECT m AS marker, CASE WHEN m <= 2 THEN m ELSE 0 END AS kind FROM range(1, 21) r(m)')})) UNION ALL SELECT *, false FROM (SELECT {_COUNTS} FROM ({_machine_of('SELECT m AS marker, m AS kind FROM range(1, 21) r(m)')}))",
    "w30_classes": " UNION ALL ".join(f"({_counts_of(_same(n), 'markers, c, l, "at"', f'{chr(39)}{s}{chr(39)} AS size, ')})" for s, n in (("A", 50), ("B", 100), ("C", 200), ("D", 300))),
    "w31_two_phase": sql("two_phase", "SELECT * FROM phases UNION ALL SELECT max(marker) + 1, 'F', 'final', max(epoch) + 1, 0, false FROM phases HAVING count(*) > 0", "phases"),
    "scan_prune": "SELECT l_returnflag, count(*) AS n, count(DISTINCT l_suppkey) AS ranks FROM lineitem WHERE l_shipdate >= TIMESTAMP '1996-01-01' GROUP BY 1",
    "ranks_markers_grid": sql("f2", "SELECT marker, count(*) AS ranks, count(*) FILTER (path_sig IS NULL) AS absent FROM grid GROUP BY marker", "grid"),
    "asof_epoch": sql("f2", "SELECT marker, max(CASE WHEN state = 'C' THEN marker END) OVER (ORDER BY marker) AS clustered_at FROM phases", "phases"),
    "range_epoch": sql("f4", f"SELECT epoch, count(*) AS n FROM (SELECT {days('ts')} AS day FROM events) JOIN (SELECT epoch, min(marker) AS low, max(marker) AS high FROM phases GROUP BY epoch) ON day BETWEEN low AND high GROUP BY epoch", "phases"),
    "sites_intersect": sql("f2", f"SELECT * FROM {_ENDS[0]} INTERSECT SELECT * FROM {_ENDS[1]}"),
    "sites_except": sql("f2", f"SELECT * FROM {_ENDS[0]} EXCEPT SELECT * FROM {_ENDS[1]}"),
    "cost_rollup": sql("f2", f"SELECT state, action, sum(n)::BIGINT AS n, count(*) AS markers FROM phases JOIN ({_PATHS}) USING (marker) GROUP BY ROLLUP (state, action)", "phases"),
    "cost_cube": sql("f2", f"SELECT state, action, sum(n)::BIGINT AS n, count(*) AS markers FROM phases JOIN ({_PATHS}) USING (marker) GROUP BY CUBE (state, action)", "phases"),
    "state_pivot": sql("f2", 'SELECT epoch, count(*) FILTER (state = \'AT\') AS "AT", count(*) FILTER (state = \'C\') AS "C", count(*) FILTER (state = \'L\') AS "L" FROM phases GROUP BY epoch', "phases"),
    "top_ranks_bytes": sql("f2", "SELECT rank, count(*) * 48 AS bytes FROM t GROUP BY rank ORDER BY bytes DESC, rank LIMIT 10"),
    "tumbling_sig": _WINDOW(5, 5, 3),
    "sliding_sig": _WINDOW(6, 3, 0),
    "session_phases": "SELECT rank, epoch_us(min(ts)) AS first_us, count(*) AS n FROM (SELECT user_id AS rank, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (SELECT *, coalesce(ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 2 DAY, true)::INT AS new FROM events)) GROUP BY rank, s",
}


def _calls(classes: int) -> str:
    from ..sources.skeletons import template

    return ", ".join(f"({c}, {place})" for c, place, _, _ in template(classes))


def _program_replay(name: str) -> str:
    """Times of a regular program and of its leads, the smallest rank of each class, from the rule for its calls' times."""
    from ..sources.skeletons import PROGRAMS

    spec = PROGRAMS[name]
    part = lambda x: f"(CASE WHEN {x} = 0 THEN 0 WHEN {x} = side - 1 THEN 2 ELSE 1 END)"
    kind = part("rank % side") if spec.classes == 3 else f"{part('rank // side')} * 3 + {part('rank % side')}"
    skew = " + (rank * 37) % 101 * 4" if spec.skew else ""
    return f"""SELECT '{name}' AS program, p, app, app AS unclustered, online, events, {_ACC('app', 'online')} AS accuracy, {_ACC('app', 'online')} AS accuracy_app FROM (
  SELECT max(p) AS p, sum(t)::BIGINT AS app, sum(CASE WHEN rank = lead THEN t * size ELSE 0 END)::BIGINT AS online, sum(n + 1)::BIGINT AS events FROM (
    SELECT *, min(rank) OVER (PARTITION BY class) AS lead, count(*) OVER (PARTITION BY class) AS size FROM (
      SELECT p, rank, class, sum((place * {spec.work} * (((rank * 37) % 21 - 10) * {spec.noise} + 1000)) // 1000 + (rank * 7 + marker * 13 + place * 5) % 11{skew}) + {spec.warmup * spec.work} AS t, count(*) + {spec.warmup} AS n
      FROM (SELECT *, {kind} AS class FROM (SELECT side, side * side AS p, unnest(range(0, side * side)) AS rank FROM (SELECT floor(sqrt(least(count(*), 256)))::BIGINT AS side FROM customer))) r
      JOIN (VALUES {_calls(spec.classes)}) c(of_class, place) ON of_class = class, range(1, {spec.markers * spec.stride + 1}) m(marker) GROUP BY p, rank, class)))"""


ORACLES |= {f"program_replay_{n}": _program_replay(n) for n in ("bt", "lu", "sp", "wavefront", "lu_weak")}
ORACLES["w28_markers"], ORACLES["w29_recluster"] = ORACLES["sweep_markers"], ORACLES["sweep_recluster"]
