"""Running a rule set: waves fused by backlog, staged star tables, pipelined phases, concurrent combinations."""

from __future__ import annotations

import time
from concurrent.futures import Future, ThreadPoolExecutor
from dataclasses import dataclass, field
from functools import reduce
from threading import Lock

from pyspark import StorageLevel
from pyspark.sql import DataFrame, functions as F

from ..facts.entities import stage_folder, staged
from ..fuse.adaptive import Marks, pick_mode
from ..fuse.estimate import Statistics
from ..fuse.split import FusedStar, HalfRule, fuse as fuse_pair, lift, split
from ..match import cross, stars, together
from ..match.enumerate import flat_side, fused_plan
from ..model.graph import PropertyGraph
from ..rules.rule import Rule
from .schedule import PlacementGraph, schedule_steps

class TableStore:
    """Star tables on shared files, the disk tier, with some of them held in memory as the schedule says."""

    def __init__(self, spark) -> None:
        self.folder, self.spark, self.held = stage_folder(spark), spark, {}
        self.cached: dict[str, DataFrame] = {}
        self.lock = Lock()
        self.evictions = self.releases = 0

    def put(self, name: str, df: DataFrame) -> DataFrame:
        self.held[name] = staged(df, f"{self.folder}/{name}")
        return self.held[name]

    def get(self, name: str) -> DataFrame:
        """The table, from memory if it is held there."""
        return self.cached.get(name, self.held[name])

    def load(self, name: str) -> None:
        """Takes a table to memory; blocks that do not fit stay on local disks, the files stay as they are."""
        with self.lock:
            if name not in self.cached:
                self.cached[name] = self.held[name].persist(StorageLevel.MEMORY_AND_DISK)

    def evict(self, name: str) -> None:
        """Out of memory, back to the files alone; combinations that still read it read the files."""
        with self.lock:
            df = self.cached.pop(name, None)
        if df is not None:
            df.unpersist()
            self.evictions += 1

    def release(self, name: str) -> None:
        """No rule needs the table any more: out of memory, files deleted."""
        with self.lock:
            df = self.cached.pop(name, None)
        if df is not None:
            df.unpersist()
        if self.held.pop(name, None) is not None:
            path, fs = self._path(name)
            fs.delete(path, True)
            self.releases += 1

    def bytes(self, name: str) -> int:
        path, fs = self._path(name)
        return fs.getContentSummary(path).getLength()

    def _path(self, name: str):
        path = self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(f"{self.folder}/{name}")
        return path, path.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration())


@dataclass(frozen=True)
class RunReport:
    counts: dict[str, tuple[int, int]]  # rule -> candidates, satisfied
    seconds: float
    star_tables: int
    star_bytes: int
    order: list[str]
    modes: list[str] = field(default_factory=list)
    evictions: int = 0
    releases: int = 0


@dataclass
class _Table:
    """A star table of a run: what it is made from, how large it should get, how many combinations still read it."""

    name: str
    make: DataFrame
    size: float
    readers: int = 0
    job: Future | None = None
    rows: float = 0.0
    bytes: int = 0


def run(
    graph: PropertyGraph, rules: list[Rule], fuse: str = "adaptive", compress: bool = True, pipelined: bool = True, concurrent: int = 4, schedule: str = "greedy",
    seed: int = 0, marks: Marks = Marks(1e7, 1e10), vectorised: bool = True, strategy: str = "auto", wave: int = 25, memory: float | None = None,
) -> RunReport:
    """Counts of all rules, with every switch of the ablation.

    A loop of three steps.  Fuse: all rules not yet scheduled are fused, with fuse="adaptive"
    under the mode that the backlog asks for (rows of the star tables that submitted, unfinished
    combinations read).  Schedule: the placement model orders them by estimated table sizes
    within `memory` bytes (None: half of all tables); the first `wave` rules are submitted.
    Release: stars of the other rules go back unfused, to be fused anew next time; tables
    leave memory when the schedule says so and their files go with their last reader.

    Combinations start as soon as their tables are there (pipelined) or after all tables of
    the wave are; `concurrent` of them run side by side.  vectorised=False tests predicates
    row by row in Python.  Rules over lists that join by the same values of one star table are
    submitted in one wave and counted together, from the pairs that these values give.
    """
    began = time.time()
    spark = next(iter(graph.vertices.values())).sparkSession
    store = TableStore(spark)
    by_name = {r.name: r for r in rules}
    known = Statistics.of(graph, [h for r in rules for h in split(r)])
    pending: dict[str, Future] = {}
    counts, order, modes, built = {}, [], [], []
    meet = together.bases(rules) if compress and vectorised and strategy in ("auto", "bucket") else {}
    made: dict[tuple[str, str], tuple[_Table, object, HalfRule]] = {}
    lock = Lock()

    def build(table: _Table) -> None:
        table.rows = store.put(table.name, table.make).count()
        table.bytes = store.bytes(table.name)

    def side(rule: Rule, which: str):
        table, kind, half = made[rule.name, which]
        table.job.result()
        frame = store.get(table.name)
        if not compress:
            return frame, kind
        return stars.retrieve(stars.StarTable(frame, kind.columns, kind.star), half)

    def count(names: list[str], evict: frozenset[str]) -> dict[str, tuple[int, int]]:
        for t in evict:
            store.evict(t)
        own = {made[n, s][0].name: made[n, s][0] for n in names for s in "lr"}
        for t in own.values():
            t.job.result()
            if t.readers > 1:
                store.load(t.name)
        if len(names) == 1:
            rule = by_name[names[0]]
            row = cross.counted(rule, side(rule, "l"), side(rule, "r"), strategy, vectorised, flat=not compress).head()
        else:
            table, kind, _ = made[names[0], "l"]
            halves = {(n, s): made[n, s][2] for n in names for s in "lr"}
            row = together.counted([by_name[n] for n in names], stars.StarTable(store.get(table.name), kind.columns, kind.star), halves).head()
        for t in own.values():
            with lock:
                t.readers -= sum(t.name in (made[n, "l"][0].name, made[n, "r"][0].name) for n in names)
                last = t.readers == 0
            if last:
                store.release(t.name)
        return {n: (row[2 * i], row[2 * i + 1]) for i, n in enumerate(names)}

    def stars_of(own: list[Rule], mode: str, number: int) -> tuple[list[tuple[FusedStar | None, list[HalfRule]]], dict[str, list[int]]]:
        """Groups of halves that share a table, and the groups each rule reads."""
        if compress:
            groups = [(star, list(star.members)) for star in fused_plan(own, mode, graph, known)]
        else:
            groups = [(None, [half]) for rule in own for half in split(rule)]
        needs: dict[str, list[int]] = {r.name: [] for r in own}
        for k, (_, members) in enumerate(groups):
            for half in members:
                needs[half.rule].append(k)
        return groups, needs

    with ThreadPoolExecutor(max(1, concurrent)) as builders, ThreadPoolExecutor(max(1, concurrent)) as combiners:
        todo, number = list(rules), 0
        while todo:
            with lock:
                backlog = sum(made[n, s][0].rows for n, f in pending.items() if not f.done() for s in "lr")
            mode = pick_mode(backlog, marks) if fuse == "adaptive" else {"all": "greedy", "none": "off"}[fuse]
            modes.append(mode)
            groups, needs = stars_of(todo, mode, number)
            label = lambda k: f"w{number}_{groups[k][1][0].center}{k}"
            sizes = {label(k): max(1.0, known.bytes_of(star if star is not None else lift(members[0]))) for k, (star, members) in enumerate(groups)}
            wanted = {r: tuple(dict.fromkeys(label(k) for k in ks)) for r, ks in needs.items()}
            room = max([sum(sizes.values()) / 2 if memory is None else memory, *(sum(sizes[t] for t in ts) for ts in wanted.values())])
            steps, _, _ = schedule_steps(PlacementGraph(sizes, wanted, sizes, room, load=sizes, send=sizes, hot_capacity=room / 2 + max(sizes.values())), schedule, seed)
            alike = lambda s: (meet[s.rule], wanted[s.rule]) if s.rule in meet and len(wanted[s.rule]) == 1 else s.rule
            begun = {alike(s) for s in steps[:wave]}
            chosen = steps[:wave] + [s for s in steps[wave:] if alike(s) in begun]  # what is counted with a rule of the wave is no further work
            names = {s.rule for s in chosen}
            todo = [r for r in todo if r.name not in names]
            tables = {}
            for k, (star, members) in enumerate(groups):
                here = [h for h in members if h.rule in names]
                if not here:
                    continue  # restored: its rules are fused anew
                if star is None:
                    frame, kind = flat_side(graph, here[0])
                else:
                    kind = stars.match_star(graph, star if len(here) == len(members) else reduce(fuse_pair, [lift(h) for h in here]))
                    frame = kind.frame
                tables[label(k)] = table = _Table(label(k), frame, sizes[label(k)], len({h.rule for h in here}))
                for half in here:
                    made[half.rule, half.side] = (table, kind, half)
            built += tables.values()
            for step in chosen:  # stars are matched in the order in which rules need them
                for t in wanted[step.rule]:
                    if tables[t].job is None:
                        tables[t].job = builders.submit(build, tables[t])
            if not pipelined:
                for t in tables.values():
                    t.job.result()
            order += [s.rule for s in chosen]
            jobs: dict[object, list] = {}
            for step in chosen:
                jobs.setdefault(alike(step), []).append(step)
            for own in (own for steps_of in jobs.values() for own in together.packed(steps_of)):
                members, evict = [s.rule for s in own], frozenset().union(*(s.evict for s in own))
                if concurrent > 1:
                    pending |= dict.fromkeys(members, combiners.submit(count, members, evict))
                else:
                    counts |= count(members, evict)
            number += 1
        counts |= {n: f.result()[n] for n, f in pending.items()}
    return RunReport({r.name: counts[r.name] for r in rules}, time.time() - began, len(built), sum(t.bytes for t in built), order, modes, store.evictions, store.releases)
