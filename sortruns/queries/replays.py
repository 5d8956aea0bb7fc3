"""Record-by-record replays of the two-heap method in recursive SQL, with look-ahead, gap buffer and the rules that
toss no coin."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from ..config import RunConfig
from ..operators.generate import generate_runs
from .base import query, stream, stream_sql

#: What a rule says in the replay; true is the upper heap.
PLACE = {
    "alternate": "NOT placed_up",
    "mean": "ik > imean",
    "median": "ik > imed",
    "useful": "coalesce(CAST(ru AS DOUBLE) / nullif(len(up2) + len(nup2), 0), 0) >= coalesce(CAST(rl AS DOUBLE) / nullif(len(low2) + len(nlow2), 0), 0)",
}
RELEASE = {
    "alternate": "NOT gave_up",
    "balancing": "len(up) + len(nup) >= len(low) + len(nlow)",
    "useful": "coalesce(CAST(ru AS DOUBLE) / nullif(len(up) + len(nup), 0), 0) >= coalesce(CAST(rl AS DOUBLE) / nullif(len(low) + len(nlow), 0), 0)",
}
_HEAP = "CAST([] AS STRUCT(k BIGINT, a BIGINT)[])"
_HELD = "CAST([] AS STRUCT(k BIGINT, n BIGINT, a BIGINT)[])"
_OUTS = "CAST([] AS STRUCT(seg VARCHAR, k BIGINT, a BIGINT)[])"
_GIVEN = "lambda x: {{'seg': '{0}', 'k': x.k, 'a': x.a}}"


def replay(source: str, cfg: RunConfig) -> str:
    """SQL for the releases (run_id, segment, seg_pos, key, arrival) of a stream (arrival, key)."""
    ahead, gap = cfg.buffers()
    place = PLACE[cfg.placement]
    put = lambda heap, sign, name: f"CASE WHEN place = '{name}' THEN list_sort(list_append({heap}, {{'k': {sign}ik, 'a': ia}})) ELSE {heap} END"
    low_of, up_of = (_GIVEN.format(s) for s in ("in_low", "in_up"))
    return f"""WITH RECURSIVE src AS ({source}),
 inp AS (SELECT row_number() OVER (ORDER BY arrival) - 1 AS i, arrival AS a, key AS k, avg(key) OVER w AS mean, median(key) OVER w AS med, count(*) OVER () AS n
   FROM src WINDOW w AS (ORDER BY arrival ROWS BETWEEN CURRENT ROW AND {max(ahead, 1) - 1} FOLLOWING)),
 size AS (SELECT count(*) AS n FROM src),
 go(step, nxt, low, up, nlow, nup, lo, hi, placed_up, gave_up, rl, ru, run, held, ga, gb, reading, filling, was, outs) AS (
  SELECT 0, 0, {_HEAP}, {_HEAP}, {_HEAP}, {_HEAP}, CAST(NULL AS BIGINT), CAST(NULL AS BIGINT), true, true, 0, 0, 0, {_HELD}, CAST(NULL AS BIGINT), CAST(NULL AS BIGINT), false, true, 0, {_OUTS}
  UNION ALL
  SELECT step + 1, nxt2, {put('low2', '-', 'low')}, {put('up2', '', 'up')}, {put('nlow2', '-', 'nlow')}, {put('nup2', '', 'nup')}, lo2, hi2,
    CASE WHEN ruled THEN place IN ('up', 'nup') ELSE placed_up END, CASE act WHEN 'low' THEN false WHEN 'up' THEN true ELSE gave_up END,
    CASE act WHEN 'switch' THEN 0 WHEN 'low' THEN rl + 1 ELSE rl END, CASE act WHEN 'switch' THEN 0 WHEN 'up' THEN ru + 1 ELSE ru END,
    run + CAST(act = 'switch' AS INTEGER), CASE WHEN flush OR act IN ('switch', 'end') THEN {_HELD} ELSE held1 END,
    CASE WHEN act IN ('switch', 'end') THEN NULL WHEN flush THEN s[mid].k ELSE ga END, CASE WHEN act IN ('switch', 'end') THEN NULL WHEN flush THEN coalesce(s[mid + 1].k, s[mid].k) ELSE gb END,
    act IN ('low', 'up') OR (act = 'read' AND offered), filling AND act = 'fill', run,
    CASE WHEN flush THEN list_concat(list_transform(s[:mid], {low_of}), list_transform(list_reverse(s[mid + 1:]), {up_of}))
      WHEN act IN ('switch', 'end') THEN list_transform(s, {low_of}) WHEN act IN ('low', 'up') AND NOT parking THEN [{{'seg': act, 'k': pk, 'a': pa}}] ELSE {_OUTS} END
  FROM (
   SELECT *, CASE WHEN len(s) > 1 THEN list_position(list_transform(range(1, len(s)), lambda j: s[j + 1].k - s[j].k), list_max(list_transform(range(1, len(s)), lambda j: s[j + 1].k - s[j].k))) ELSE len(s) END AS mid,
    CASE WHEN ik IS NULL OR offered THEN NULL
      WHEN lo IS NULL THEN CASE WHEN len(up2) > 0 AND ik >= up2[1].k THEN 'up' WHEN len(low2) > 0 AND ik <= -low2[1].k THEN 'low' WHEN {place} THEN 'up' ELSE 'low' END
      WHEN ik >= hi THEN 'up' WHEN ik <= lo THEN 'low'
      WHEN len(nup2) > 0 AND ik >= nup2[1].k THEN 'nup' WHEN len(nlow2) > 0 AND ik <= -nlow2[1].k THEN 'nlow' WHEN {place} THEN 'nup' ELSE 'nlow' END AS place,
    ik IS NOT NULL AND NOT offered AND (lo IS NULL OR (ik < hi AND ik > lo)) AS ruled
   FROM (
    SELECT *, (stored AND len(held1) = {gap}) OR (act IN ('switch', 'end') AND ga IS NULL AND len(held) > 0) AS flush,
      CASE WHEN (stored AND len(held1) = {gap}) OR act IN ('switch', 'end') THEN list_sort(held1) ELSE {_HELD} END AS s
    FROM (
     SELECT *, (act IN ('low', 'up') AND parking) OR offered AS stored,
       CASE WHEN act IN ('low', 'up') AND parking THEN list_append(held, {{'k': pk, 'n': len(held), 'a': pa}}) WHEN offered THEN list_append(held, {{'k': ik, 'n': len(held), 'a': ia}}) ELSE held END AS held1
     FROM (
      SELECT b.*, i.k AS ik, i.a AS ia, i.mean AS imean, i.med AS imed, nxt + CAST(act IN ('fill', 'read') AS INTEGER) AS nxt2,
        {gap} >= 2 AND ga IS NULL AS parking, act = 'read' AND ga IS NOT NULL AND coalesce(i.k BETWEEN ga AND gb, false) AS offered
      FROM (
       SELECT *, CASE act WHEN 'up' THEN up[1].k WHEN 'low' THEN -low[1].k END AS pk, CASE act WHEN 'up' THEN up[1].a WHEN 'low' THEN low[1].a END AS pa,
        CASE act WHEN 'switch' THEN nlow WHEN 'low' THEN low[2:] ELSE low END AS low2, CASE act WHEN 'switch' THEN nup WHEN 'up' THEN up[2:] ELSE up END AS up2,
        CASE WHEN act = 'switch' THEN {_HEAP} ELSE nlow END AS nlow2, CASE WHEN act = 'switch' THEN {_HEAP} ELSE nup END AS nup2,
        CASE act WHEN 'switch' THEN NULL WHEN 'low' THEN -low[1].k WHEN 'up' THEN coalesce(lo, up[1].k) ELSE lo END AS lo2,
        CASE act WHEN 'switch' THEN NULL WHEN 'up' THEN up[1].k WHEN 'low' THEN coalesce(hi, -low[1].k) ELSE hi END AS hi2
       FROM (SELECT *, CASE WHEN filling AND len(low) + len(up) < {cfg.heap_size()} AND nxt < size.n THEN 'fill' WHEN reading AND nxt < size.n THEN 'read'
          WHEN len(low) + len(up) + len(nlow) + len(nup) = 0 THEN 'end' WHEN len(low) + len(up) = 0 THEN 'switch'
          WHEN len(low) > 0 AND len(up) > 0 THEN CASE WHEN {RELEASE[cfg.release]} THEN 'up' ELSE 'low' END WHEN len(up) > 0 THEN 'up' ELSE 'low' END AS act
         FROM go, size WHERE nxt < size.n OR len(low) + len(up) + len(nlow) + len(nup) + len(held) > 0)
      ) b LEFT JOIN inp i ON i.i = b.nxt AND act IN ('fill', 'read'))))))
 SELECT CAST(was AS INTEGER) AS run_id, o.seg AS segment, row_number() OVER (PARTITION BY was, o.seg ORDER BY step, nth) - 1 AS seg_pos, o.k AS key, o.a AS arrival
 FROM (SELECT step, was, unnest(outs) AS o, generate_subscripts(outs, 1) AS nth FROM go)"""


def _replayed(name: str, cfg: RunConfig, source: str = "customer") -> None:
    @query(name, replay(stream_sql(source), cfg))
    def _(spark: SparkSession, d: str) -> DataFrame:
        return generate_runs(stream(spark, d, source), cfg).select("run_id", "segment", "seg_pos", "key", "arrival")


for _p in PLACE:
    _replayed(f"dh_replay_place_{_p}", RunConfig(64, "both", lookahead=6, gap=8, placement=_p, release="alternate"))
for _r in RELEASE:
    _replayed(f"dh_replay_release_{_r}", RunConfig(64, "both", lookahead=6, gap=8, placement="mean", release=_r))
_replayed("dh_full_alternate_orders", RunConfig(64, "both", lookahead=4, gap=12, placement="alternate", release="alternate"), "orders")
_replayed("dh_replay_full_alternate", RunConfig(48, "both", lookahead=4, gap=12, placement="alternate", release="alternate"))
_replayed("dh_replay_gap_only", RunConfig(48, "gap", gap=10, placement="alternate", release="alternate"))
_replayed("dh_replay_lookahead_only", RunConfig(48, "lookahead", lookahead=8, placement="median", release="balancing"))
