"""Queries and SQL of the change feeds and of the state store."""

from __future__ import annotations


from retract.operators import cf, zset
from retract.operators.state import StateStore
from retract.plans.collaborative import H, PAIRS, base, gone, sims
from retract.sources import tables as T
from retract.streaming import replay


def stored_forget(s, d):  # noqa: ANN001, ANN201
    """Item counts kept as files: 20 users leave in two requests, one of them sent twice; then compaction and purge."""
    h = T.interactions(s, d, "parts")
    ids = T.withdrawals(h, 20)
    store = StateStore(s, replay.folder(s, "state"), ["item_id"], "n", 16)
    store.write_base(cf.item_counts(h))
    for name, part in (("a", ids[:10]), ("b", ids[10:]), ("a", ids[:10])):
        store.append_delta(name, zset.delta(T.user_rows(h, part).select("item_id"), -1))
    store.compact(purge=True)
    return store.read()


QUERIES = {
    "state_store_forget": stored_forget,
    "stream_replay_cf": lambda s, d: replay.replayed(s, d, lambda h: T.withdrawals(h, 5)),
    **{f"stream_window_{k}": (lambda s, d, k=k: replay.windows(s, d, k)) for k in ("tumbling", "sliding", "session")},
    "stream_dedup": replay.deduplicated,
    "stream_state_history": replay.histories,
    "stream_static_join": replay.joined,
    "stream_stream_join": replay.stream_join,
}

SQL = {
    "state_store_forget": f"WITH h0 AS ({H['parts']}) SELECT item_id, count(*) AS n FROM h0 WHERE user_id NOT IN {gone(20)} GROUP BY 1",
    "stream_replay_cf": base("events", 5) + sims() + PAIRS,
    "stream_window_tumbling": "SELECT CAST(floor(epoch(ts) / 86400) * 86400 AS BIGINT) AS start_s, CAST(floor(epoch(ts) / 86400) * 86400 + 86400 AS BIGINT) AS end_s, count(*) AS n FROM events GROUP BY ALL",
    "stream_window_sliding": "SELECT start_s, start_s + 86400 AS end_s, count(*) AS n FROM (SELECT CAST(floor(epoch(ts) / 21600) * 21600 AS BIGINT) - 21600 * k AS start_s FROM events, range(4) r(k)) GROUP BY ALL",
    "stream_window_session": "WITH e AS (SELECT user_id, ts, CASE WHEN epoch(ts) - epoch(lag(ts) OVER w) < 21600 THEN 0 ELSE 1 END AS b FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), g AS (SELECT *, sum(b) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM e) SELECT user_id, CAST(floor(epoch(min(ts))) AS BIGINT) AS start_s, CAST(floor(epoch(max(ts))) + 21600 AS BIGINT) AS end_s, count(*) AS n FROM g GROUP BY user_id, s",
    "stream_dedup": "SELECT event_id, user_id, event_type FROM events",
    "stream_state_history": "SELECT user_id, count(*) AS n, arg_max(event_type, event_id) AS last_type FROM events GROUP BY 1",
    "stream_static_join": "SELECT event_id, c_mktsegment FROM events JOIN customer ON c_custkey = user_id",
    "stream_stream_join": "SELECT p.event_id AS p, e.event_id FROM events p JOIN events e ON p.user_id = e.user_id AND e.ts < p.ts AND e.ts >= p.ts - INTERVAL 1 HOUR WHERE p.event_type = 'purchase'",
}
