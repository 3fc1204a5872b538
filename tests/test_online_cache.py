"""The online baseline against a replay of the events in order of time."""

import json
from collections import defaultdict

import pyarrow.parquet as pq

SF = "/root/testdata/sf0.001"


def replay(events):
    gain, foot, jobs = defaultdict(int), defaultdict(int), defaultdict(set)
    for e in events:
        if e["user_id"] is None or e["ts"] is None:
            continue
        k = json.loads(e["props"] or "{}").get("k")
        hour = e["ts"].strftime("%Y%m%d%H")
        for level, key in ((1, (hour[:8], e["event_type"])), (2, (hour[:8], e["event_type"], str(k)))):
            gain[hour, e["user_id"], key] += level * int(abs(e["value"] or 0) * 100 + 0.5)
            foot[key] += 1
            jobs[key].add((hour, e["user_id"]))
    links = [(h, f, g) for (h, _, f), g in gain.items() if g >= 1 and len(jobs[f]) > 1]
    cap = max(1, int(sum(foot[f] for f in {f for _, f, _ in links}) * 0.1))
    seen, earned, stored = defaultdict(int), defaultdict(int), set()
    hits = misses = 0
    for hour in sorted({h for h, _, _ in links}):
        now = [(f, g) for h, f, g in links if h == hour]
        had = set(stored)
        for f, g in now:
            hits, misses = hits + (f in had), misses + (f not in had)
            seen[f] += 1
            earned[f] += g
        stored |= {f for f, _ in now if seen[f] >= 2 and foot[f] <= cap}
        while sum(foot[f] for f in stored) > cap:
            stored.remove(min(stored, key=lambda f: earned[f] / foot[f]))
    return hits, misses, cap


def test_replay_in_order_of_time(spark):
    from planreuse.streaming.events import online_cache

    got = online_cache(spark, SF).first()
    assert (got["hits"], got["misses"], got["cap"]) == replay(pq.read_table(f"{SF}/events.parquet").to_pylist())
