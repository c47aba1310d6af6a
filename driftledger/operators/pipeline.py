"""Timing of the agent: concurrent stages, throttling by duty cycle, hand-off cache.

A first-in-first-out server has the closed form done = S + max over earlier jobs of
(arrival - S before), S the running sum of costs; two stages are two such windows. A
throttled server is the same in a clock that runs only while the agent is awake. All
times are whole microseconds.
"""

from __future__ import annotations

import random
from collections import OrderedDict, deque
from collections.abc import Iterator
from fractions import Fraction

import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

WAKE_US = 5_000_000


def fifo(jobs: DataFrame, arrival: str, cost: str, out: str) -> DataFrame:
    """Completion times of one server for each host, in the order of (arrival, job)."""
    upto = Window.partitionBy("vm").orderBy(arrival, "job").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return (
        jobs.withColumn("__s", F.sum(cost).over(upto))
        .withColumn(out, F.col("__s") + F.max(F.col(arrival) - (F.col("__s") - F.col(cost))).over(upto)).drop("__s")
    )


def tandem(jobs: DataFrame) -> DataFrame:
    """Two concurrent stages (jobs: vm, job, arr_us, c1_us, c2_us)."""
    return fifo(fifo(jobs, "arr_us", "c1_us", "done1_us"), "done1_us", "c2_us", "done2_us")


def serial(jobs: DataFrame) -> DataFrame:
    """Both rounds of a file before the next file."""
    return fifo(jobs.withColumn("c_us", F.col("c1_us") + F.col("c2_us")), "arr_us", "c_us", "done2_us").drop("c_us")


def sleep_us(theta: Fraction, wake_us: int = WAKE_US) -> int:
    return int(wake_us * theta / (1 - theta))


def to_awake(t: Column, wake: int, sleep: int) -> Column:
    cycle = wake + sleep
    return F.floor(t / F.lit(cycle).cast("long")) * wake + F.least(F.pmod(t, F.lit(cycle).cast("long")), F.lit(wake).cast("long"))


def from_awake(u: Column, wake: int, sleep: int) -> Column:
    """An exact end of a wake window maps to that end, not to the next start."""
    cycle, rest = wake + sleep, F.pmod(u, F.lit(wake).cast("long"))
    laps = F.floor(u / F.lit(wake).cast("long"))
    return F.when((rest == 0) & (u > 0), (laps - 1) * cycle + wake).otherwise(laps * cycle + rest)


def clocked(jobs: DataFrame, theta: Fraction, wake_us: int = WAKE_US) -> DataFrame:
    """Stage times in the clock that runs only while the agent is awake; ``real_us`` is the arrival."""
    sleep = sleep_us(theta, wake_us)
    return tandem(jobs.withColumn("real_us", F.col("arr_us")).withColumn("arr_us", to_awake(F.col("arr_us"), wake_us, sleep)))


def throttled(jobs: DataFrame, theta: Fraction, wake_us: int = WAKE_US, every_stage: bool = False) -> DataFrame:
    """Chunking and sending run only while awake; reading the log is never throttled, unless ``every_stage``.

    Then the log is read at the next moment awake, which only delays arrivals in sleep.
    """
    sleep = sleep_us(theta, wake_us)
    if not sleep:
        return tandem(jobs)
    arrivals = jobs
    if every_stage:
        cycle = wake_us + sleep
        asleep = F.pmod("arr_us", F.lit(cycle).cast("long")) >= wake_us
        arrivals = jobs.withColumn("arr_us", F.when(asleep, (F.floor(F.col("arr_us") / F.lit(cycle).cast("long")) + 1) * cycle).otherwise(F.col("arr_us")))
    back = lambda c: from_awake(F.col(c), wake_us, sleep)
    return clocked(arrivals, theta, wake_us).withColumn("arr_us", F.col("real_us")).withColumn("done1_us", back("done1_us")).withColumn("done2_us", back("done2_us")).drop("real_us")


def gated(jobs: DataFrame, theta: Fraction, wake_us: int = WAKE_US) -> DataFrame:
    """The other reading of throttling: sleep holds back the start of work, and what has begun goes on.

    A start depends on the completion before it, so there is no closed form: a host's jobs
    are streamed in order through a fold.
    """
    sleep, cols = sleep_us(theta, wake_us), ["vm", "job", "arr_us", "c1_us", "c2_us", "done1_us", "done2_us"]
    cycle = wake_us + sleep

    def awake(t: int) -> int:
        return t if t % cycle < wake_us else (t // cycle + 1) * cycle

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        now, one, two = None, 0, 0
        for frame in frames:
            rows = []
            for vm, job, arr, c1, c2 in zip(*(frame[c] for c in cols[:5])):
                if vm != now:
                    now, one, two = vm, 0, 0
                one = awake(max(int(arr), one)) + int(c1)
                two = awake(max(one, two)) + int(c2)
                rows.append((vm, job, arr, c1, c2, one, two))
            yield pd.DataFrame(rows, columns=cols).astype("int64")

    rows = jobs.select(*cols[:5]).repartition("vm").sortWithinPartitions("vm", "arr_us", "job")
    return rows.mapInPandas(run, ", ".join(f"{c} long" for c in cols))


def occupancy(items: DataFrame, enter: str, leave: str) -> DataFrame:
    """Greatest number of entries held at once by each host: a sweep over entries and exits."""
    moves = items.select("vm", F.col(enter).alias("t"), F.lit(1).alias("d")).unionByName(items.select("vm", F.col(leave).alias("t"), F.lit(-1).alias("d")))
    netted = moves.groupBy("vm", "t").agg(F.sum("d").alias("d"))
    upto = Window.partitionBy("vm").orderBy("t").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return netted.withColumn("held", F.sum("d").over(upto)).groupBy("vm").agg(F.max("held").alias("max_held"), F.count(F.lit(1)).alias("moments"))


_CACHE = "vm long, cap long, policy string, blocks long, hits long, second_reads long, waits long, wait_us long, done_us long"


class _Held:
    """Entries of a bounded cache by digest, each with the number of its blocks that wait to be sent."""

    def __init__(self, cap: int, policy: str, seed: int):
        self.cap, self.policy, self.rng = cap, policy, random.Random(seed)
        self.waiting: OrderedDict = OrderedDict()
        self.keys: list = []  # for random victims: a list, and where each key is in it
        self.place: dict = {}

    def __contains__(self, key) -> bool:
        return key in self.waiting

    def __len__(self) -> int:
        return len(self.waiting)

    def drop(self, key) -> None:
        del self.waiting[key]
        if self.policy == "random":
            at, last = self.place.pop(key), self.keys.pop()
            if last != key:
                self.keys[at], self.place[last] = last, at

    def put(self, key) -> None:
        """Keep a block; beyond the capacity an entry is replaced. A block that is there already is touched."""
        if key in self.waiting:
            self.waiting[key] += 1
            if self.policy == "lru":
                self.waiting.move_to_end(key)
            return
        while self.policy != "block" and len(self.waiting) >= self.cap:
            self.drop(self.rng.choice(self.keys) if self.policy == "random" else next(iter(self.waiting)))
        self.waiting[key] = 1
        if self.policy == "random":
            self.place[key] = len(self.keys)
            self.keys.append(key)

    def take(self, key) -> bool:
        """Send one block of an entry; True if that frees it."""
        self.waiting[key] -= 1
        if not self.waiting[key]:
            self.drop(key)
            return True
        return False


class _Host:
    """Producer and consumer of one host under one capacity and policy."""

    def __init__(self, vm: int, cap: int, policy: str, seed: int):
        self.vm, self.cap, self.policy, self.held = vm, cap, policy, _Held(cap, policy, seed + vm)
        self.blocks = self.hits = self.again = self.waits = self.wait = self.done = self.made = self.sent = 0
        self.line: deque = deque()  # cut, in order, not yet taken: (digest, made, c1, c2, wanted)
        self.exits: deque = deque()  # entries taken but still being sent, by the time they leave

    def consume(self, until: int | None) -> None:
        """Let the sender take blocks from the front of the line until a time."""
        while self.line and (until is None or max(self.sent, self.line[0][1]) < until):
            key, made, c1, c2, wanted = self.line.popleft()
            there = key in self.held
            cost = (c2 if there else c1 + c2) if wanted else 1
            if wanted:
                self.hits += there
                self.again += not there
            self.sent = self.done = max(self.sent, made) + cost
            if there and self.held.take(key):
                self.exits.append(self.sent)

    def leave(self, now: int) -> None:
        while self.exits and self.exits[0] <= now:
            self.exits.popleft()

    def add(self, key, arr: int, c1: int, c2: int, wanted: bool) -> None:
        self.blocks += 1
        start = asked = max(self.made, arr)
        self.consume(start)
        self.leave(start)
        if self.policy == "block":
            while key not in self.held and len(self.held) + len(self.exits) >= self.cap:
                if not self.exits:
                    self.consume(max(self.sent, self.line[0][1]) + 1)
                start = max(start, self.exits[0] if self.exits else start)
                self.leave(start)
            self.waits += start > asked
            self.wait += start - asked
        self.made = start + c1
        if self.policy != "none":
            self.held.put(key)
        self.line.append((key, self.made, c1, c2, wanted))

    def row(self) -> tuple:
        self.consume(None)
        return self.vm, self.cap, self.policy, self.blocks, self.hits, self.again, self.waits, self.wait, self.done


def cache(blocks: DataFrame, variants: list[tuple[int, str]], seed: int = 1) -> DataFrame:
    """Producer-consumer cache of each host (blocks: vm, job, arr_us, c1_us, c2_us, wanted, digest) under each (capacity, policy).

    ``block``: entries are never replaced and the producer waits for room. ``lru``,
    ``fifo`` and ``random`` replace an unread entry instead, which is then read from disk
    a second time; a block that is cut again while it is held touches its entry, which
    ``lru`` minds and ``fifo`` does not. ``none``: no cache. The recurrence over a bounded
    cache has no closed window form, so a host's blocks are streamed in order through a
    fold, one task for each host. All variants follow the same stream: a block is shuffled
    and sorted once, however many they are.
    """
    names = [c.split()[0] for c in _CACHE.split(", ")]

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        hosts: list[_Host] = []
        for frame in frames:
            for vm, key, arr, c1, c2, wanted in zip(*(frame[c].tolist() for c in ("vm", "digest", "arr_us", "c1_us", "c2_us", "wanted"))):
                if not hosts or hosts[0].vm != vm:
                    if hosts:
                        yield pd.DataFrame([h.row() for h in hosts], columns=names)
                    hosts = [_Host(vm, cap, policy, seed) for cap, policy in variants]
                for host in hosts:
                    host.add(key, arr, c1, c2, wanted)
        if hosts:
            yield pd.DataFrame([h.row() for h in hosts], columns=names)

    rows = blocks.select("vm", "job", "arr_us", "c1_us", "c2_us", "wanted", "digest")
    return rows.repartition("vm").sortWithinPartitions("vm", "arr_us", "job").mapInPandas(run, _CACHE)
