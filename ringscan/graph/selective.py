"""Selective filtering: users are dealt to places; only records that can make edges with another place are shipped there."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import blocks
from .common import stored, units

#: Records dealt at once, and address-days of the places' summaries up to which every task gets them whole.
DEALT, SENT = 1 << 19, 200_000
#: Whether a user of place pid is shipped to place dest, in SQL and for arrays alike.
RULE = {"both": "pid <> dest", "upper": "dest < pid", "parity": "(dest < pid) = ((pid + dest) % 2 = 0) AND dest <> pid"}
ALLOWED = {"both": lambda pid, dest: pid != dest, "upper": lambda pid, dest: dest < pid, "parity": lambda pid, dest: ((dest < pid) == ((pid + dest) % 2 == 0)) & (dest != pid)}


def summaries(x: DataFrame, buckets: int | None = None) -> DataFrame:
    """Each place's distinct address-days, or only the hashed buckets they fall into (a bitmap of that many bits)."""
    if buckets:
        return x.select("pid", _bucket(buckets)).distinct()
    return x.select("pid", "ip", "day").distinct()


def _bucket(buckets: int):
    return F.expr(f"pmod(xxhash64(ip, day), {buckets}L)").alias("bucket")


def _chosen(x: DataFrame, w_min: int, side: str, records: str, prune: str, buckets: int | None = None) -> DataFrame:
    """Records with the list of places (dests) that they go to."""
    s = summaries(x, buckets)
    own, key = (x.select("*", _bucket(buckets)), ["bucket"]) if buckets else (x, ["ip", "day"])
    holders = s.groupBy(*key).agg(F.collect_list("pid").alias("dests"))
    match = own.join(holders, key).withColumn("dests", F.expr(f"filter(dests, dest -> {RULE[side]})")).where("size(dests) > 0").drop("bucket")
    match = match.repartition("user")  # what follows stays with the user
    count = F.count("*") if prune == "keys" or w_min <= 1 else F.countDistinct("unit")
    by = match.selectExpr("user", "unit", "explode(dests) AS dest").groupBy("user", "dest").agg(count.alias("c")).where(f"c >= {w_min}")
    users = by.groupBy("user").agg(F.collect_list("dest").alias("wanted"))
    if records == "whole":
        return x.join(users.withColumnRenamed("wanted", "dests"), "user")
    return match.join(users, "user").withColumn("dests", F.expr("array_intersect(dests, wanted)")).drop("wanted").where("size(dests) > 0")


def shipped(logins: DataFrame, parts: int = 240, w_min: int = 2, weight: str = "as", side: str = "parity", records: str = "matching", prune: str = "keys", buckets: int | None = None) -> DataFrame:
    """Records labelled with the place they go to.

    side: ``both`` places get the other's, or the ``upper`` one's go to the lower, or ``parity`` deals this evenly.
    records: those ``matching`` the place's summary, or a user's ``whole`` list.  prune: a user is chosen by w_min
    shared ``keys``, or (tighter) by w_min units (``as``) among them; w_min 1 chooses by any shared key.  With ``buckets`` the
    summaries are bitmaps: they take less room, and ship some records too many, never too few."""
    x = units(logins, weight).withColumn("pid", F.expr(f"CAST(pmod(user, {parts}) AS BIGINT)"))
    return _chosen(x, w_min, side, records, prune, buckets).selectExpr("*", "explode(dests) AS dest").drop("dests")


def _by_users(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.Table]:
    """Records in the order of their users, some ``DEALT`` at a time, but all of a user at once."""
    held, n, limit = [], 0, DEALT
    for b in batches:
        held.append(b)
        n += b.num_rows
        if n >= limit:
            t = pa.Table.from_batches(held)
            user = t["user"].to_numpy()
            cut = int(np.searchsorted(user, user[-1]))
            if cut:
                yield t.slice(0, cut)
            held, n = t.slice(cut).to_batches(), len(t) - cut
            limit = max(DEALT, 2 * n)
    if n:
        yield pa.Table.from_batches(held)


def _members(lists: pa.Array, parts: int) -> np.ndarray:
    """A row for each place: which of the comma-joined lists name it."""
    named = pc.split_pattern(lists, ",")
    out = np.zeros((parts, len(lists)), bool)
    out[named.flatten().cast(pa.int64()).to_numpy(), np.repeat(np.arange(len(lists)), named.value_lengths().to_numpy())] = True
    return out


def _dealing(parts: int, tasks: int, ship: int, side: str, whole: bool, by_unit: bool, key: list[str]):
    """Records (user, ip, day, unit, dests) to packed lists: a row for each place, side and set of users, with all of its address-days."""
    names = ["place", "side", *key, "n", "who", "at"]

    def dealt(t: pa.Table) -> Iterator[pa.RecordBatch]:
        users, who = np.unique(t["user"].to_numpy(), return_inverse=True)
        pid, task = users % parts, users // parts % tasks
        day = blocks._codes(t["ip"], t["day"])
        unit = blocks._codes(t["unit"]) if "unit" in key else day
        n_units = int(unit.max()) + 1
        group = np.unique(day * n_units + unit, return_inverse=True)[1]
        order = np.lexsort((who, group))
        who, unit, group = who[order], unit[order], group[order]
        heads = t.select(key).take(pa.array(order[np.flatnonzero(np.r_[True, group[1:] != group[:-1]])])).combine_chunks()
        dests = t["dests"].combine_chunks().dictionary_encode()
        named, which = _members(dests.dictionary, parts), dests.indices.to_numpy()[order]
        own, of_task = pid[who], task[who]
        if by_unit:
            pairs, pair = np.unique(who * n_units + unit, return_inverse=True)
            of_pair = pairs // n_units

        def packed(at: np.ndarray, side: int, *places: int) -> Iterator[pa.RecordBatch]:
            if not len(at):
                return
            cut = np.flatnonzero(np.r_[True, group[at][1:] != group[at][:-1]])
            n = np.diff(np.r_[cut, len(at)]).astype(np.int32)
            there = np.zeros(len(users), bool)
            there[who[at]] = True
            place = (np.cumsum(there) - 1)[who[at]].astype(np.uint16 if there.sum() <= 1 << 16 else np.uint32)
            lists = [heads[c].combine_chunks().take(pa.array(group[at][cut])) for c in key] + [pa.array(n), pa.array(users[there])]
            one = [pa.ListArray.from_arrays(pa.array([0, len(c)], pa.int32()), c) for c in lists]
            for p in places:
                yield pa.RecordBatch.from_arrays([pa.array([p], pa.int32()), pa.array([side], pa.int32()), *one, pa.array([place.tobytes()], pa.binary())], names=names)

        for dest in range(parts):
            fit = named[dest][which] & ALLOWED[side](pid, dest)[who]
            if by_unit:
                seen = np.zeros(len(pairs), bool)
                seen[pair[fit]] = True
                c = np.bincount(of_pair[seen], minlength=len(users))
            else:
                c = np.bincount(who[fit], minlength=len(users))
            go = np.flatnonzero((c >= max(ship, 1))[who] & (whole | fit))
            mine = np.flatnonzero(own == dest)
            for i in range(tasks):
                yield from packed(go[of_task[go] == i], 0, dest * tasks + i)
                yield from packed(mine[of_task[mine] == i], 3, dest * tasks + i)
            yield from packed(mine, 1, *range(dest * tasks, (dest + 1) * tasks))

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in _by_users(batches):
            yield from dealt(t)

    return deal


def _unpacked(rows: pa.Table) -> pa.Table:
    """Packed rows to the lists that ``blocks.tabled`` takes."""
    flat = {c: blocks._flat(rows[c]) for c in rows.column_names if c in ("ip", "day", "unit", "n")}
    ends = np.r_[0, np.cumsum(flat["n"][0].to_numpy(), dtype=np.int64)]
    each = flat["n"][1]
    users = []
    for who, at in zip(rows["who"], rows["at"], strict=True):
        who = who.values.to_numpy()
        users.append(who[np.frombuffer(at.as_buffer(), np.uint16 if len(who) <= 1 << 16 else np.uint32)])
    lists = pa.LargeListArray.from_arrays(pa.array(ends), pa.array(np.concatenate(users)))
    return pa.table({"side": np.repeat(rows["side"].to_numpy(), each), **{c: v for c, (v, _) in flat.items() if c != "n"}, "users": lists})


def build(logins: DataFrame, w_min: int = 2, weight: str = "as", parts: int = 40, side: str = "parity", records: str = "matching", prune: str = "keys", ship: int | None = None, buckets: int | None = None) -> DataFrame:
    """Edges (u1, u2, w): remote records and the place's own meet on (place, address-day), as lists, and are counted there.

    ``ship`` is the threshold of the selection where it isn't w_min (1: every user that shares anything).  All records
    that two users share are at one place, so no pair moves."""
    x = stored(units(logins, weight).where("day IS NOT NULL").withColumn("pid", F.expr(f"CAST(pmod(user, {parts}) AS BIGINT)")))  # read several times
    least_ship = w_min if ship is None else ship
    once = side == "both" and least_ship <= w_min  # an edge's users are shipped both ways: the larger one's place tells it
    n = x.count()
    if not n:
        return x.selectExpr("user AS u1", "user AS u2", "1L AS w").limit(0)
    # a place's shipped users are dealt to so many tasks, each with all of the place's own
    tasks = math.ceil(n / blocks.RECORDS)
    key, whole = ["ip", "day", *blocks.shipped_unit(x)], records == "whole"
    own, by = (x.withColumn("bucket", _bucket(buckets)), ["bucket"]) if buckets else (x, ["ip", "day"])
    of_places = stored(own.groupBy("pid", *by).agg(F.count("*").alias("c")))
    held = of_places.groupBy(*by).agg(F.sum("c").alias("c"), F.expr("array_join(transform(collect_list(pid), p -> CAST(p AS STRING)), ',')").alias("dests"))
    held = (held if whole else held.where("c > 1")).drop("c")  # what one record alone has makes no pair
    own = own.select("user", *key, *(by if buckets else []))
    if of_places.count() <= SENT:
        match = own.repartition("user").join(F.broadcast(held), by)
    else:
        match = own.join(held, by).repartition("user")
    kind = dict(x.dtypes)
    shape = f"place int, side int, {', '.join(f'{c} array<{kind[c]}>' for c in key)}, n array<int>, who array<bigint>, at binary"
    rows = match.select("user", *key, "dests").sortWithinPartitions("user")
    sent = rows.mapInArrow(_dealing(parts, tasks, least_ship, side, whole, prune != "keys" and least_ship > 1, key), shape)
    met = sent.repartitionById(parts * tasks, "place").mapInArrow(blocks.places(w_min, 0, both_ways=not once, opened=_unpacked), blocks.EDGES)
    return met if once or side != "both" else met.distinct()
