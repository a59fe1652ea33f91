"""Semi-naive evaluation of analysed programs, a round at a time.

Each recursive predicate has a full relation and a delta, both placed by the columns
that the delta is probed by. A round joins deltas with static sides, which are placed
and cached once, drops repetitions inside each task, sends the derived tuples through
one exchange, drops the others' repetitions and what is known, and checkpoints what
is left as the next delta. Under the settings of `session.LOOP` nothing else is
shuffled. Full is a list of placed parts, one a round. Parts of like size are merged a
few at a time, so a tuple is rewritten a logarithmic number of times, not every few rounds.

Predicates with a recursive min or max keep improvements in parts likewise: candidates
are aggregated (map side first), compared with each part, and only improved values go
on; a key's value is the best of all parts.

Keys of a static side with very many rows are dealt over several tasks (`SkewedIndex`).
A restart reads parts too: a round writes its delta and what it merged, nothing else.
"""

from __future__ import annotations

import json
import time
import uuid
from collections.abc import Callable
from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..lang.analysis import AnalyzedProgram, ProgramError, Stratum, analyze, infer_schema, type_name
from ..lang.ast import Atom, Program, Rule
from ..lang.parser import parse
from ..operators.dedup import counted_dedup, dedup_local, dedup_placed, difference
from ..operators.exchange import ExchangeOptions, exchange
from ..operators.joins import BudgetError, SkewedIndex, StaticIndex
from ..metrics import PhaseTimer
from ..session import LOOP, cut, cut_and_count, drop_cut, settings
from ..storage import materialise
from . import planner
from .planner import Version, atom_frame
from .shortcut import best_of_components, passed_over


class DivergenceError(RuntimeError):
    """No fixpoint within the allowed rounds."""


@dataclass(frozen=True)
class Options:
    """strategy: semi_naive or naive. static: index (placed, kept), rebuild (placed anew
    each round) or broadcast. diff: hash, sort or tagged. place: key or uniform.
    local_dedup: True, False, or "auto": on, but off for some rounds when it removed little.
    phases: force and time each phase of a round.
    broadcast_delta: deltas up to this many rows are sent to all tasks instead.
    prep, transport: as in `ExchangeOptions`; the session's settings where None.
    compact_every: parts of like size that are merged into one.
    heavy_rows: rows from which a key of a static side is dealt over tasks; None: never.
    shortcut: a recursive min or max that passes values on over a symmetric relation is found by
    components (`plans.shortcut`); other recursion, and what needs rounds to show, save or limit, goes by rounds."""

    partitions: int | None = None
    strategy: str = "semi_naive"
    static: str = "index"
    diff: str = "hash"
    place: str = "key"
    local_dedup: bool | str = "auto"
    prep: str | None = None
    transport: str | None = None
    broadcast_delta: int = 0
    max_rounds: int = 1000
    row_budget: int | None = None
    compact_every: int = 4
    heavy_rows: int | None = 200_000
    keep_sorted: bool = False
    distinct_early: bool = False
    detail: bool = False
    phases: bool = False
    checkpoint_dir: str | None = None
    checkpoint_every: int = 1
    parallel_components: bool = False
    stop_after: int | None = None
    shortcut: bool = False

    def by_rounds(self) -> bool:
        """Whether anything is asked for that only rounds give."""
        return not self.shortcut or self.strategy != "semi_naive" or self.detail or self.phases or self.transport == "staged" or any(x is not None for x in (self.row_budget, self.checkpoint_dir, self.stop_after))


@dataclass
class FixpointResult:
    relations: dict[str, DataFrame]
    rounds: list[dict]
    seconds: float
    status: str = "ok"
    indexes: list[StaticIndex] = field(default_factory=list, repr=False)
    written: dict[str, int] = field(default_factory=dict, repr=False)
    phases: PhaseTimer = field(default_factory=PhaseTimer, repr=False)

    def __getitem__(self, pred: str) -> DataFrame:
        return self.relations[pred]

    def rounds_table(self, spark: SparkSession) -> DataFrame:
        """(predicate, round, derived, sent, delta, full, seconds); counts not taken are null."""
        rows = [(r["predicate"], r["round"], r.get("derived"), r.get("sent"), r["delta"], r["full"], float(r["seconds"])) for r in self.rounds]
        return spark.createDataFrame(rows, "predicate string, round int, derived long, sent long, delta long, full long, seconds double")

    def register(self, prefix: str = "") -> None:
        """Make every relation a view for SQL."""
        for p, df in self.relations.items():
            df.createOrReplaceTempView(f"{prefix}{p}")

    def release(self) -> None:
        for i in self.indexes:
            i.release()


@dataclass
class Part:
    """A checkpointed piece of a relation; `name` says where a restart finds it, once it is saved;
    `old` is what candidates of a recursive min or max are joined with."""

    df: DataFrame
    rows: int
    name: str = field(default_factory=lambda: uuid.uuid4().hex)
    old: DataFrame | None = field(default=None, repr=False)


class Parts:
    """Placed parts that grow by one a round, the last of them being the delta. `written`
    counts the rows that went into parts, merged ones among them."""

    def __init__(self, keys: list[str], options: Options):
        self.keys, self.options = keys, options
        self.parts: list[Part] = []
        self.delta: DataFrame | None = None
        self.rows = self.delta_rows = self.written = 0
        self.has_delta = False  # whether the last part is the last round's delta
        self.stale: list[DataFrame] = []

    @staticmethod
    def _union(parts: list[DataFrame]) -> DataFrame:
        out = parts[0]
        for p in parts[1:]:
            out = out.unionByName(p)
        return out

    def _one(self, parts: list[DataFrame]) -> DataFrame:
        """What several parts hold together."""
        raise NotImplementedError

    def _grow(self, delta: DataFrame, rows: int) -> None:
        self.delta, self.delta_rows = delta, rows
        self.has_delta = bool(rows or not self.parts)
        if self.has_delta:
            self.parts.append(Part(delta, rows))
            self.written += rows
        self._compact()

    def settle(self) -> None:
        """A round without candidates: the last delta is a part like others."""
        self.delta_rows, self.has_delta = 0, False

    def before(self) -> list[Part]:
        return self.parts[:-1] if self.has_delta else list(self.parts)

    def _compact(self) -> None:
        """Merge the newest parts before the delta while the oldest of them is not much larger than the rest."""
        k = max(2, self.options.compact_every)
        old = self.before()
        newest = self.parts[len(old) :]
        while len(old) >= k and old[-k].rows <= k * sum(p.rows for p in old[1 - k :]):
            df, rows = cut_and_count(self._one([p.df for p in old[-k:]]))
            self.stale += [p.df for p in old[-k:]]
            self.written += rows
            old = [*old[:-k], Part(df, rows)]
        self.parts = old + newest


class RelationState(Parts):
    """Set relation of disjoint parts."""

    def _one(self, parts: list[DataFrame]) -> DataFrame:
        # Placed tuples stay where they are; only Spark's knowledge of it is lost in a union.
        out = self._union(parts).repartition(self.placed_on, *self.keys) if self.placed_on else self._union(parts)
        return out.sortWithinPartitions(*out.columns) if self.options.keep_sorted else out

    placed_on: int | None = None

    def full(self) -> DataFrame:
        return self._union([p.df for p in self.parts])

    def full_before(self) -> DataFrame:
        """Full without the delta."""
        old = self.before()
        return self._union([p.df for p in old]) if old else self.parts[0].df.limit(0)

    def lacking(self, fresh: DataFrame) -> DataFrame:
        """What full lacks. Part by part: each keeps its placement, of a union Spark would
        forget it and shuffle full in every round."""
        if self.options.diff == "tagged":
            return difference(fresh, self.full(), "tagged") if self.parts else fresh
        for part in self.parts:
            fresh = difference(fresh, part.df, self.options.diff)
        return fresh

    def absorb(self, placed: DataFrame) -> int:
        """Tuples of `placed` not known yet become the delta and part of full."""
        fresh = self.lacking(dedup_placed(placed))
        if self.options.keep_sorted:
            fresh = fresh.sortWithinPartitions(*fresh.columns)
        delta, n = cut_and_count(fresh)
        self.rows += n
        self._grow(delta, n)
        return n


class AggState(Parts):
    """One value a key, which only improves."""

    def __init__(self, keys: list[str], value: str, fn: str, options: Options):
        super().__init__(keys, options)
        self.value, self.fn = value, F.min if fn == "min" else F.max
        self.best_of = F.least if fn == "min" else F.greatest  # nulls aside, as min and max
        self.better = (lambda new, old: new < old) if fn == "min" else (lambda new, old: new > old)

    def _one(self, parts: list[DataFrame]) -> DataFrame:
        return self._union(parts).groupBy(*self.keys).agg(self.fn(self.value).alias(self.value))

    def full(self) -> DataFrame:
        """The best value of each key, merged into one part if need be."""
        if len(self.parts) > 1:
            df, rows = cut_and_count(self._one([p.df for p in self.parts]))
            self.stale += [p.df for p in self.parts if p.df is not self.delta]
            self.written += rows
            self.parts, self.has_delta = [Part(df, rows)], False
        return self.parts[0].df

    full_before = full

    def absorb(self, candidates: DataFrame) -> int:
        # One join a part and one comparison at the end: each step more is analysed anew by the driver in every round.
        best, olds = candidates.groupBy(*self.keys).agg(self.fn(self.value).alias(self.value)), []
        for part in self.parts:
            if part.old is None:
                part.old = part.df.select(*self.keys, F.col(self.value).alias(f"_old_{part.name}")).hint("shuffle_hash")
            best = best.join(part.old, self.keys, "left")
            olds.append(F.col(f"_old_{part.name}"))
        old = F.lit(None) if not olds else olds[0] if len(olds) == 1 else self.best_of(*olds)
        if olds:
            best = best.where(old.isNull() | self.better(F.col(self.value), old))
        flagged = cut(best.select(*self.keys, self.value, old.isNotNull().alias("_known")))
        n, fresh = flagged.agg(F.count("*"), F.count(F.when(~F.col("_known"), 1))).first()
        self.rows += fresh
        self._grow(flagged.drop("_known"), n)
        return n


State = RelationState | AggState
#: Local dedup pauses for PAUSE rounds when more than the share USEFUL of the tuples was left.
USEFUL, PAUSE = 0.8, 8
#: Tuples a task from which a delta is worth a local dedup of what is derived from it.
SMALL = 20_000


class _Loop:
    """One recursive stratum."""

    def __init__(self, spark: SparkSession, stratum: Stratum, known: dict[str, DataFrame], arity: dict[str, int], types: dict[str, list[str]], facts: dict[str, DataFrame], options: Options):
        self.spark, self.stratum, self.known, self.types, self.facts, self.o = spark, stratum, known, types, facts, options
        self.x = ExchangeOptions.of(spark, ExchangeOptions(options.prep, options.transport, options.partitions))
        self.group = set(stratum.preds)
        self.base = [Version(r, None, planner.join_order(r, None)) for r in stratum.rules if not any(a.pred in self.group for a in r.positive())]
        self.steps = [v for r in stratum.rules for v in planner.differentiate(r, self.group)]
        self.placed = planner.placement(self.steps, arity, stratum.preds)
        self.indexes: dict[tuple, StaticIndex] = {}
        self.timer = PhaseTimer()
        self.saved: set[str] = set()
        self.saved_rows = 0
        self.skip_dedup: dict[str, int] = {}
        self.last_rows = 0  # of all deltas of the round before
        self.states: dict[str, State] = {}
        for p in stratum.preds:
            agg = next((g for r in stratum.rules if r.head.pred == p and (g := r.aggregate())), None)
            if agg:
                self.states[p] = AggState([f"c{i}" for i in range(arity[p]) if i != agg[0]], f"c{agg[0]}", agg[1].fn, options)
            else:
                self.states[p] = state = RelationState([f"c{i}" for i in self.placed[p]], options)
                state.placed_on = None if options.place == "uniform" else self.x.partitions

    def _frame(self, version: Version, position: int, atom: Atom) -> DataFrame:
        if atom.pred not in self.group:
            return atom_frame(self.known[atom.pred], atom)
        s = self.states[atom.pred]
        if self.o.strategy == "naive" or version.delta_at is None:
            return atom_frame(s.full(), atom)
        if position == version.delta_at:
            return atom_frame(s.delta, atom)
        return atom_frame(s.full() if position < version.delta_at or isinstance(s, AggState) else s.full_before(), atom)

    def _frames(self, version: Version, position: int, atom: Atom, on: list[str]) -> list[DataFrame]:
        """The parts of a recursive predicate that an atom of this version reads."""
        s = self.states[atom.pred]
        if isinstance(s, AggState) or position == version.delta_at:
            return [self._frame(version, position, atom)]
        at = {i for i, a in enumerate(atom.args) if f"v_{getattr(a, 'name', '')}" in on}
        if not {int(k[1:]) for k in s.keys} <= at:  # placed by other columns: one exchange of the whole instead of one a part
            return [self._frame(version, position, atom)]
        whole = self.o.strategy == "naive" or version.delta_at is None or position < version.delta_at
        parts = [p.df for p in (s.parts if whole else s.before())] or [s.parts[0].df.limit(0)]
        return [atom_frame(p, atom) for p in parts]

    def _join(self, version: Version, cur: DataFrame, position: int, atom: Atom, on: list[str], small: bool) -> DataFrame:
        if atom.pred in self.group:
            joined = [cur.join(f.hint("shuffle_hash"), on) for f in self._frames(version, position, atom, on)]
            return RelationState._union(joined)
        if self.o.static == "broadcast":
            return cur.join(F.broadcast(atom_frame(self.known[atom.pred], atom)), on)
        key = (atom, tuple(on))
        if key not in self.indexes:
            index = StaticIndex(atom_frame(self.known[atom.pred], atom), on, self.x.partitions, reuse=self.o.static == "index")
            if self.o.static != "index":
                return index.probe(cur, on)
            self.indexes[key] = SkewedIndex(index, self.o.heavy_rows) if self.o.heavy_rows else index
        return self.indexes[key].probe(cur, on, "broadcast_delta" if small else "static")

    def _negated(self, atom: Atom) -> DataFrame:
        return atom_frame(self.known[atom.pred], atom)

    def _derive(self, versions: list[Version]) -> dict[str, DataFrame]:
        out: dict[str, DataFrame] = {}
        for v in versions:
            p = v.rule.head.pred
            delta = None if v.delta_at is None else self.states[v.rule.positive()[v.delta_at].pred]
            if delta is not None and not delta.delta_rows:
                continue
            small = delta is not None and 0 < delta.delta_rows <= self.o.broadcast_delta
            df = planner.evaluate(v, lambda i, a, v=v: self._frame(v, i, a), lambda c, i, a, on, v=v, s=small: self._join(v, c, i, a, on, s), self._negated, self.types[p], self.o.distinct_early)
            out[p] = out[p].unionByName(df) if p in out else df
        return out

    def _absorb(self, p: str, derived: DataFrame, row: dict) -> int:
        s = self.states[p]
        if self.o.detail:
            row["derived"] = derived.count()
        if isinstance(s, RelationState):
            counted = None
            if self.o.phases:
                return self._absorb_timed(s, derived)
            if self.o.local_dedup is True or self.o.detail:
                sent = dedup_local(derived) if self.o.local_dedup else derived
            elif self.o.local_dedup == "auto" and self.last_rows >= SMALL * self.x.partitions and self.skip_dedup.get(p, 0) <= 0:
                sent, counted = counted_dedup(derived)
            else:  # a small delta costs less to send than to pass through Python workers
                sent = derived
                self.skip_dedup[p] = self.skip_dedup.get(p, 0) - 1
            if self.o.detail:
                row["sent"] = sent.count()
            placed = sent.repartition(self.x.partitions) if self.o.place == "uniform" else exchange(sent, s.keys, self.x)
            n = s.absorb(placed)
            if counted and counted[1].value > USEFUL * counted[0].value:
                self.skip_dedup[p] = PAUSE
            return n
        if self.x.transport == "staged":
            derived = exchange(derived, s.keys, self.x)
        return s.absorb(derived)

    def _absorb_timed(self, s: RelationState, derived: DataFrame) -> int:
        t = self.timer
        with t.phase("join"):
            derived = cut(derived)
        with t.phase("local dedup"):
            sent = cut(dedup_local(derived) if self.o.local_dedup else derived)
        with t.phase("communication"):
            placed = cut(exchange(sent, s.keys, self.x))
        with t.phase("dedup"):
            fresh = cut(s.lacking(dedup_placed(placed)))
        with t.phase("merge"):
            n = s.absorb(fresh)
        return n

    def run(self, rounds: list[dict], resume: dict | None = None) -> str:
        spark, o = self.spark, self.o
        start = 0
        if resume:
            start = resume["round"]
            for p, s in self.states.items():
                self._load(p, s, resume[p])
        else:
            seeds = self._derive(self.base)
            for p, s in self.states.items():
                t0 = time.time()
                seed = seeds.get(p)
                if p in self.facts:
                    seed = self.facts[p] if seed is None else seed.unionByName(self.facts[p])
                if seed is None:
                    seed = spark.createDataFrame([], ", ".join(f"c{i} {planner._spark_type(t)}" for i, t in enumerate(self.types[p])))
                row: dict = {"predicate": p, "round": 1}
                self._absorb(p, seed, row)
                rounds.append(row | {"delta": s.delta_rows, "full": s.rows, "seconds": time.time() - t0})
            start = 1
        for k in range(start + 1, o.max_rounds + 2):
            if not any(s.delta_rows for s in self.states.values()):
                return "ok"
            if o.row_budget is not None and sum(s.rows for s in self.states.values()) > o.row_budget:
                return "OOM"
            if o.stop_after is not None and k > o.stop_after:
                return "stopped"
            t0 = time.time()
            self.last_rows = sum(s.delta_rows for s in self.states.values())
            derived = self._derive(self.steps)
            for p, s in self.states.items():
                row = {"predicate": p, "round": k}
                if p in derived:
                    self._absorb(p, derived[p], row)
                else:
                    s.settle()
                rounds.append(row | {"delta": s.delta_rows, "full": s.rows, "seconds": time.time() - t0})
            self._clear()
            if o.checkpoint_dir and (k - 1) % o.checkpoint_every == 0:
                self._save(k)
        raise DivergenceError(f"{', '.join(self.stratum.preds)}: no fixpoint after {o.max_rounds} rounds")

    def _clear(self) -> None:
        """Free what the round has superseded, once every predicate has advanced."""
        with self.timer.phase("memory clearing"):
            for s in self.states.values():
                while s.stale:
                    drop_cut(s.stale.pop())

    def _save(self, k: int) -> None:
        """The parts that are not saved yet; the manifest last, so that a half-written round is
        never read. Parts that were merged since stay until the folder is removed."""
        base = self._base()
        for p, s in self.states.items():
            for part in s.parts:
                if part.name not in self.saved:
                    part.df.write.mode("overwrite").parquet(f"{base}/parts/{p}/{part.name}")
                    self.saved.add(part.name)
                    self.saved_rows += part.rows
        note = json.dumps({"round": k, "state": {p: {"rows": s.rows, "delta": s.delta_rows, "has_delta": s.has_delta, "parts": [[x.name, x.rows] for x in s.parts]} for p, s in self.states.items()}})
        self.spark.createDataFrame([(note,)], "value string").coalesce(1).write.mode("overwrite").text(f"{base}/manifest/round={k}")

    def _base(self) -> str:
        return f"{self.o.checkpoint_dir}/{'+'.join(self.stratum.preds)}"

    def _load(self, p: str, s: State, saved: dict) -> None:
        for name, rows in saved["parts"]:
            df = self.spark.read.parquet(f"{self._base()}/parts/{p}/{name}")
            s.parts.append(Part(cut(df.repartition(self.x.partitions, *s.keys)), rows, name))
            self.saved.add(name)
        s.rows, s.delta_rows, s.has_delta, s.delta = saved["rows"], saved["delta"], saved["has_delta"], s.parts[-1].df

    def saved_state(self) -> dict | None:
        try:
            notes = [json.loads(r[0]) for r in self.spark.read.text(f"{self._base()}/manifest/*").collect()]
        except Exception as e:  # noqa: BLE001
            if "PATH_NOT_FOUND" in str(e):
                return None
            raise
        last = max(notes, key=lambda n: n["round"])
        return {"round": last["round"]} | last["state"]


def compile_program(program: Program | str) -> AnalyzedProgram:
    """Parse if need be, and check."""
    return analyze(parse(program) if isinstance(program, str) else program)


def validate_facts(df: DataFrame, pred: str, check_nulls: bool = True) -> list[str]:
    """Column types of an input relation; nested types and nulls are refused."""
    kinds = [type_name(f.dataType) for f in df.schema]
    if check_nulls and df.columns:
        bad = df.where(" or ".join(f"`{c}` is null" for c in df.columns)).limit(1)
        if not bad.isEmpty():
            raise ProgramError(f"{pred} holds a null")
    return kinds


def run(program: Program | str | AnalyzedProgram, edb: dict[str, DataFrame], options: Options | None = None, resume: bool = False, check_nulls: bool = True) -> FixpointResult:
    """Evaluate a program over its input relations, given by position of their columns."""
    o = options or Options()
    done = program if isinstance(program, AnalyzedProgram) else compile_program(program)
    spark = SparkSession.getActiveSession()
    assert spark is not None
    began = time.time()
    kinds = {p: validate_facts(df, p, check_nulls) for p, df in edb.items()}
    types = infer_schema(done, kinds)
    missing = [p for p in done.inputs if p not in edb and p not in done.program.facts]
    if missing:
        raise ProgramError(f"no input for {', '.join(missing)}")
    schema = lambda p: ", ".join(f"c{i} {planner._spark_type(t)}" for i, t in enumerate(types[p]))
    facts = {p: spark.createDataFrame([tuple(float(v) if t == "double" else v for v, t in zip(row, types[p], strict=True)) for row in rows], schema(p)) for p, rows in done.program.facts.items()}
    known: dict[str, DataFrame] = {}
    for p in {*done.inputs, *edb}:
        df = edb[p].toDF(*[f"c{i}" for i in range(len(edb[p].columns))]).selectExpr(*[f"cast(c{i} as {planner._spark_type(t)}) as c{i}" for i, t in enumerate(types[p])]) if p in edb else None
        known[p] = facts[p] if df is None else df.unionByName(facts[p]) if p in facts else df
    rounds: list[dict] = []
    status, indexes, timer, written = "ok", [], PhaseTimer(), {}

    def one(stratum: Stratum) -> tuple[str, list[StaticIndex]]:
        own = {p: facts[p] for p in stratum.preds if p in facts}
        if not stratum.recursive:
            known.update(_flat(stratum, known, own, types, o))
            return "ok", []
        over = None if o.by_rounds() or not check_nulls else passed_over(stratum, done, {*edb, *done.program.facts}, types)
        if over:
            t0, p = time.time(), stratum.preds[0]
            known[over] = materialise(known[over], over)  # read for the components and the seeds
            base = [r for r in stratum.rules if not any(a.pred == p for a in r.positive())]
            at, agg = base[0].aggregate()
            known[p] = best_of_components(known[over], _flat(Stratum([p], base, False), known, {}, types, o)[p], at, agg.fn)
            n = known[p].count()
            rounds.append({"predicate": p, "round": 1, "delta": n, "full": n, "seconds": time.time() - t0})
            written[p] = n
            return "ok", []
        with settings(spark, LOOP):
            loop = _Loop(spark, stratum, known, done.arity, types, own, o)
            said = loop.run(rounds, loop.saved_state() if resume and o.checkpoint_dir else None)
            known.update({p: s.full().select(*[f"c{i}" for i in range(done.arity[p])]) for p, s in loop.states.items()})
            written.update({p: s.written for p, s in loop.states.items()} | ({"saved": loop.saved_rows} if o.checkpoint_dir else {}))
            for phase, seconds in loop.timer.seconds.items():
                timer.seconds[phase] = timer.seconds.get(phase, 0.0) + seconds
        return said, list(loop.indexes.values())

    for wave in _waves(done.strata) if o.parallel_components else [[s] for s in done.strata]:
        for said, idx in _at_once(one, wave):
            status = said if said != "ok" else status
            indexes += idx
        if status != "ok":
            break
    return FixpointResult(known, rounds, time.time() - began, status, indexes, written, timer)


def _waves(strata: list[Stratum]) -> list[list[Stratum]]:
    """Strata in waves; those of a wave do not need each other."""
    level: dict[str, int] = {}
    out: dict[int, list[Stratum]] = {}
    for s in strata:
        used = {a.pred for r in s.rules for a in [*r.positive(), *[x.atom for x in r.body if hasattr(x, "atom")]]}
        n = 1 + max([level[p] for p in used if p in level and p not in s.preds], default=-1)
        for p in s.preds:
            level[p] = n
        out.setdefault(n, []).append(s)
    return [out[k] for k in sorted(out)]


def _at_once(fn: Callable, wave: list[Stratum]) -> list:
    """Run independent strata from threads of their own. The loop's settings are the
    session's, so they are set around the whole wave."""
    if len(wave) == 1:
        return [fn(wave[0])]
    from concurrent.futures import ThreadPoolExecutor

    spark = SparkSession.getActiveSession()
    with settings(spark, LOOP), ThreadPoolExecutor(len(wave)) as pool:
        return list(pool.map(fn, wave))


def _flat(stratum: Stratum, known: dict[str, DataFrame], facts: dict[str, DataFrame], types: dict[str, list[str]], o: Options) -> dict[str, DataFrame]:
    """A predicate without recursion: its rules' union, distinct or aggregated."""
    p = stratum.preds[0]

    def join(cur: DataFrame, _: int, atom: Atom, on: list[str]) -> DataFrame:
        return cur.join(atom_frame(known[atom.pred], atom), on)

    parts = [planner.evaluate(Version(r, None, planner.join_order(r, None)), lambda _, a: atom_frame(known[a.pred], a), join, lambda a: atom_frame(known[a.pred], a), types[p] if not r.aggregate() else _inner_types(r, types[p]), o.distinct_early) for r in stratum.rules]
    out = parts[0]
    for x in parts[1:]:
        out = out.unionByName(x)
    agg = stratum.rules[0].aggregate()
    if agg:
        at, a = agg
        fn = {"min": F.min, "max": F.max, "sum": F.sum, "count": F.count}[a.fn]
        keys = [f"c{i}" for i in range(len(types[p])) if i != at]
        value = fn(f"c{at}").cast(planner._spark_type(types[p][at])).alias(f"c{at}")
        out = out.distinct() if a.fn == "count" else out
        return {p: out.groupBy(*keys).agg(value).select(*[f"c{i}" for i in range(len(types[p]))])}
    if p in facts:
        out = out.unionByName(facts[p])
    return {p: out.distinct()}


def _inner_types(rule: Rule, types: list[str]) -> list[str]:
    """A counted argument keeps its own type until it is counted."""
    at, a = rule.aggregate()
    return [("string" if i == at and a.fn == "count" else t) for i, t in enumerate(types)]


def with_options(o: Options | None, **changes) -> Options:
    return replace(o or Options(), **changes)
