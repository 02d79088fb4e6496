"""Surviving networks, hop distances and affected origin-destination pairs."""

from __future__ import annotations

from collections import defaultdict, deque

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.tables import staged


def surviving_links(links: DataFrame, event_ids: DataFrame, removed: DataFrame) -> DataFrame:
    """(event_id, u, v): every event's network without its removed links."""
    return links.select("u", "v").crossJoin(F.broadcast(event_ids.select("event_id"))).join(F.broadcast(removed), ["event_id", "u", "v"], "left_anti").select("event_id", "u", "v")


def _bfs(pdf: pd.DataFrame) -> pd.DataFrame:
    out = defaultdict(list)
    for u, v in zip(pdf["u"], pdf["v"]):
        out[u].append(v)
    rows = []
    for s in sorted({*pdf["u"], *pdf["v"]}):
        seen, todo = {s: 0}, deque([s])
        while todo:
            x = todo.popleft()
            for y in out[x]:
                if y not in seen:
                    seen[y] = seen[x] + 1
                    todo.append(y)
        rows += [(pdf["event_id"].iloc[0], s, y, h) for y, h in seen.items() if y != s]
    return pd.DataFrame(rows, columns=["event_id", "o", "d", "hops"])


def hop_distances(links: DataFrame) -> DataFrame:
    """(event_id, o, d, hops) of reachable pairs; one small network a task (a city's stations bound it)."""
    return links.groupBy("event_id").applyInPandas(_bfs, "event_id int, o long, d long, hops int")


def hop_distances_frontier(links: DataFrame, longest: int) -> DataFrame:
    """The same by level-synchronous joins, for networks too large for a task; longest bounds the levels.

    Links and every level are staged: a plan reads the levels found so far, it does not hold how they were found.
    """
    links = staged(links.select("event_id", "u", "v").distinct(), "steps")
    front = staged(links.select("event_id", F.col("u").alias("o"), F.col("v").alias("d"), F.lit(1).alias("hops")), "level")
    seen = front
    for level in range(2, longest + 1):
        ahead = front.alias("a").join(links.alias("l"), F.expr("a.event_id = l.event_id AND a.d = l.u AND a.o <> l.v"))
        nxt = ahead.select("a.event_id", "a.o", F.col("l.v").alias("d")).distinct().join(seen, ["event_id", "o", "d"], "left_anti")
        front = staged(nxt.withColumn("hops", F.lit(level)), "level")
        if front.isEmpty():
            break
        seen = seen.unionByName(front)
    return seen


def affected_pairs(normal: DataFrame, disrupted: DataFrame, event_ids: DataFrame, extra_hops: int = 10) -> DataFrame:
    """Pairs reachable in the intact network that an event cuts or makes longer by more than extra_hops."""
    every = normal.select("o", "d", F.col("hops").alias("d_normal")).crossJoin(F.broadcast(event_ids.select("event_id")))
    both = every.join(disrupted.select("event_id", "o", "d", F.col("hops").alias("d_disrupted")), ["event_id", "o", "d"], "left")
    kind = F.when(F.col("d_disrupted").isNull(), "cut").when(F.col("d_disrupted") - F.col("d_normal") > extra_hops, "long")
    return both.withColumn("kind", kind).where("kind IS NOT NULL")


def major_events(events: DataFrame, least_minutes: int = 30, inclusive: bool = True) -> DataFrame:
    """Events on working days that last least_minutes (day 0 is a Sunday)."""
    long = F.col("minutes") >= least_minutes if inclusive else F.col("minutes") > least_minutes
    return events.where(long & ~(F.col("day") % 7).isin(0, 6))


def working_days(table: DataFrame, day: str = "day") -> DataFrame:
    """Rows of Monday to Friday (day 0 is a Sunday)."""
    return table.where(~(F.col(day) % 7).isin(0, 6))


def _stretches(pdf: pd.DataFrame) -> pd.DataFrame:
    root = {}

    def find(x):
        while root.setdefault(x, x) != x:
            x = root[x]
        return x

    for u, v in zip(pdf["u"], pdf["v"]):
        root[find(u)] = find(v)
    return pd.DataFrame({"event_id": [pdf["event_id"].iloc[0]], "n_links": [len(pdf)], "stretches": [len({find(x) for x in list(root)})]})


def stretch_components(removed: DataFrame) -> DataFrame:
    """Connected stretches among each event's removed links (one where all are adjacent); an event's links are few."""
    return removed.groupBy("event_id").applyInPandas(_stretches, "event_id int, n_links long, stretches long")


def shortest_paths(links: DataFrame, hops: DataFrame, longest: int) -> DataFrame:
    """(o, d, path): the lexicographically least of each pair's shortest station sequences, level by level."""
    step = F.broadcast(links.select("u", "v").distinct())
    front = links.select(F.col("u").alias("o"), F.col("v").alias("d"), F.array("u", "v").alias("path")).distinct()
    seen = front
    for level in range(2, longest + 1):
        ahead = front.join(step, F.expr("d = u")).select("o", F.col("v").alias("d"), F.concat("path", F.array("v")).alias("path"))
        ahead = ahead.join(hops.where(F.col("hops") == level).select("o", "d"), ["o", "d"], "left_semi")
        front = ahead.groupBy("o", "d").agg(F.min("path").alias("path"))
        seen = seen.unionByName(front)
    return seen


def affected_on_path(paths: DataFrame, affected: DataFrame, removed: DataFrame) -> DataFrame:
    """(event_id, o, d, touched): stations of the pair's usual path that lie on the broken stretch."""
    hit = removed.select("event_id", F.explode(F.array("u", "v")).alias("s")).groupBy("event_id").agg(F.collect_set("s").alias("hit"))
    return affected.join(paths, ["o", "d"]).join(F.broadcast(hit), "event_id").select("event_id", "o", "d", F.size(F.array_intersect("path", "hit")).alias("touched"))
