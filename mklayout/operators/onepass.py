"""One-pass greedy assignment: exact sequential form, combination units, batches with a handed-on state, optimistic workers, files."""

from __future__ import annotations

import heapq
import random
from dataclasses import dataclass, field

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.keys import null_token, tokenise, tokens
from ..session import staged, with_row_id

MARK = -1  # a value seen in several slots
LIMIT = 200_000_000  # rows of the declared one-task operator


@dataclass
class Assigner:
    """Value maps, slot sizes and the turning pointer. choose: least_filled, hash, round_robin or random; decide: rotate, first, rarest or largest."""

    keys: int
    slots: int
    choose: str = "least_filled"
    decide: str = "rotate"
    seed: int = 0
    maps: list[dict] = field(default_factory=list)
    sizes: list[int] = field(default_factory=list)
    seen: list[dict] = field(default_factory=list)
    pointer: int = 0
    cases: list[int] = field(default_factory=lambda: [0, 0, 0])

    def __post_init__(self):
        self.maps = self.maps or [{} for _ in range(self.keys)]
        self.seen = self.seen or [{} for _ in range(self.keys)]
        self.sizes = self.sizes or [0] * self.slots
        self.heap = [(n, s) for s, n in enumerate(self.sizes)]
        heapq.heapify(self.heap)
        self.turn, self.random = sum(self.sizes), random.Random(self.seed)

    def _free(self, values) -> int:
        if self.choose == "least_filled":
            while self.heap[0][0] != self.sizes[self.heap[0][1]]:
                heapq.heapreplace(self.heap, (self.sizes[self.heap[0][1]], self.heap[0][1]))
            return self.heap[0][1]
        if self.choose == "hash":
            import zlib

            return zlib.crc32(str(values[0]).encode()) % self.slots
        if self.choose == "round_robin":
            self.turn += 1
            return (self.turn - 1) % self.slots
        return self.random.randrange(self.slots)

    def _decisive(self, found, usable, values) -> int:
        if self.decide == "first":
            return usable[0]
        if self.decide == "rarest":
            return min(usable, key=lambda i: (self.seen[i].get(values[i], 0), i))
        if self.decide == "largest":
            return max(usable, key=lambda i: (self.sizes[found[i]], -i))
        key = next(i for i in ((self.pointer + j) % self.keys for j in range(self.keys)) if i in usable)
        self.pointer = (key + 1) % self.keys
        return key

    def assign(self, values, weight: int = 1) -> tuple[int, int]:
        """(slot, case 1 to 3) of the next row. None is no value: it is never looked up and never decides."""
        found = [m.get(v) if v is not None else None for m, v in zip(self.maps, values)]
        usable = [i for i, s in enumerate(found) if s is not None and s != MARK]
        if not usable:
            case, slot = 1, self._free(values)
        elif len({found[i] for i in usable}) == 1:
            case, slot = 2, found[usable[0]]
        else:
            case, slot = 3, found[self._decisive(found, usable, values)]
        for i, (m, v) in enumerate(zip(self.maps, values)):
            if v is None:
                continue
            if found[i] is None:
                m[v] = slot
            elif found[i] != slot:
                m[v] = MARK
            if self.decide == "rarest":
                self.seen[i][v] = self.seen[i].get(v, 0) + weight
        self.sizes[slot] += weight
        self.cases[case - 1] += 1
        return slot, case

    def assign_all(self, values: list[tuple], weights) -> list[tuple[int, int]]:
        """assign for many rows in turn. Two keys under the default rules, without NULL, go through one plain loop."""
        if self.keys != 2 or (self.choose, self.decide) != ("least_filled", "rotate") or any(a is None or b is None for a, b in values):
            return [self.assign(v, w) for v, w in zip(values, weights)]
        (one, two), sizes, heap, out, cases = self.maps, self.sizes, self.heap, [], self.cases
        for (a, b), w in zip(values, weights):
            x, y = one.get(a), two.get(b)
            if x is None or x < 0:
                if y is None or y < 0:
                    while heap[0][0] != sizes[heap[0][1]]:
                        heapq.heapreplace(heap, (sizes[heap[0][1]], heap[0][1]))
                    case, slot = 1, heap[0][1]
                else:
                    case, slot = 2, y
            elif y is None or y < 0 or x == y:
                case, slot = 2, x
            else:
                case, slot = 3, (y if self.pointer else x)
                self.pointer = 1 - self.pointer
            if x is None:
                one[a] = slot
            elif x != slot:
                one[a] = MARK
            if y is None:
                two[b] = slot
            elif y != slot:
                two[b] = MARK
            sizes[slot] += w
            cases[case - 1] += 1
            out.append((slot, case))
        return out

    def state(self) -> list[tuple[int, str, int]]:
        """(key, value, slot or MARK) of all maps."""
        return [(i, v, s) for i, m in enumerate(self.maps) for v, s in m.items()]


def _values(frame, k: int) -> list[tuple]:
    """Rows of tokens; the token of NULL becomes None, as NULL links nothing."""
    columns = [[None if v == null_token(i) else v for v in frame[f"t{i}"]] for i in range(k)]
    return list(zip(*columns))


def _run(rows: DataFrame, k: int, slots: int, weighted: bool, options: dict, keep: bool = False) -> DataFrame:
    """rows(row_id, t0, .., [n]) in order in one task -> (row_id, slot, case), with keep also t0, .."""
    names = [f"t{i}" for i in range(k)] if keep else []

    def run(batches):
        a = Assigner(k, slots, **options)
        for b in batches:
            got = a.assign_all(_values(b, k), b["n"].tolist() if weighted else [1] * len(b))
            yield pd.DataFrame({"row_id": b["row_id"], "slot": pd.array([s for s, _ in got], "int32"), "case": pd.array([c for _, c in got], "int32"), **{t: b[t] for t in names}})

    return rows.coalesce(1).mapInPandas(run, ", ".join(["row_id long, slot int, case int", *(f"{t} string" for t in names)]))


@dataclass
class State:
    """What a run leaves for the next: a log (version, token, slot or MARK), of which a token's last entry counts, slot sizes and the turning pointer."""

    log: DataFrame
    sizes: list[int]
    pointer: int = 0
    version: int = 0

    @classmethod
    def empty(cls, spark, slots: int) -> State:
        return cls(spark.createDataFrame([], "version int, token string, slot int"), [0] * slots)

    def of(self, found: DataFrame) -> DataFrame:
        """(token, slot): the last entries of the tokens in found."""
        some = self.log.join(found, "token", "left_semi")
        return some.groupBy("token").agg(F.max_by("slot", "version").alias("slot"))

    def latest(self) -> DataFrame:
        return self.log.groupBy("token").agg(F.max_by("slot", "version").alias("slot"))


def _looked_up(flat: DataFrame, k: int, state: State) -> DataFrame:
    """flat with s0, s1, ..: the state's slots of its tokens."""
    names = [f"t{i}" for i in range(k)]
    known = staged(state.of(flat.select(F.explode(F.array(*names)).alias("token")).distinct()), "known")
    for i, t in enumerate(names):
        flat = flat.join(known.select(F.col("token").alias(t), F.col("slot").alias(f"s{i}")), t, "left")
    return flat


def _seeded(a: Assigner, frame, values: list[tuple]) -> None:
    """Put the looked-up slots of a batch's tokens into the maps, unless they are there."""
    for i, m in enumerate(a.maps):
        for v, s in zip((x[i] for x in values), frame[f"s{i}"]):
            if v is not None and s == s and v not in m:
                m[v] = int(s)


def assign_batch(flat: DataFrame, k: int, slots: int, state: State, order: list[str] | None = None, weighted: bool = False, **options) -> tuple[DataFrame, State]:
    """flat(row_id, t0, .., [n]) in order after state -> ((row_id, slot, case), the next state).

    One task, which holds the batch's own tokens only: what the state knows of them is joined to the rows.
    """
    by = [*(order or []), "row_id"]
    rows = _looked_up(flat, k, state).orderBy(*by)
    sizes, pointer = list(state.sizes), state.pointer

    def run(batches):
        a = Assigner(k, slots, sizes=list(sizes), pointer=pointer, **options)
        for b in batches:
            values = _values(b, k)
            _seeded(a, b, values)
            got = [a.assign(v, w) for v, w in zip(values, b["n"] if weighted else [1] * len(b))]
            yield pd.DataFrame({"kind": pd.array([0] * len(b), "int32"), "row_id": b["row_id"], "token": None, "slot": pd.array([s for s, _ in got], "int32"), "case": pd.array([c for _, c in got], "int32")})
        entries = [(1, None, v, s, None) for m in a.maps for v, s in m.items()] + [(2, n, None, s, None) for s, n in enumerate(a.sizes)] + [(3, a.pointer, None, None, None)]
        for lo in range(0, len(entries), 50_000):
            yield pd.DataFrame(entries[lo : lo + 50_000], columns=["kind", "row_id", "token", "slot", "case"]).astype({"kind": "int32", "row_id": "Int64", "slot": "Int32", "case": "Int32"})

    out = staged(rows.coalesce(1).mapInPandas(run, "kind int, row_id long, token string, slot int, case int"), "batch")
    after = {r.slot: r.row_id for r in out.where("kind = 2").collect()}  # a row for each slot
    turned = out.where("kind = 3").first()
    delta = out.where("kind = 1").select(F.lit(state.version + 1).alias("version"), "token", "slot")
    nxt = State(state.log.unionByName(delta), [int(after.get(s, state.sizes[s])) for s in range(slots)], turned.row_id if turned else state.pointer, state.version + 1)
    return out.where("kind = 0").select("row_id", "slot", "case"), nxt


def assign_sequential(df: DataFrame, keys: list[str], slots: int, order: list[str], row_id: str = "row_id", unit: str = "row", **options) -> DataFrame:
    """(row_id, slot, case), staged: the row-by-row method over key tokens and row ids only, in one task by definition.

    unit="combination" assigns distinct key combinations instead, weighted by their rows, so its one task sees as many
    rows as there are combinations. Raises above LIMIT units. State of another run goes in as maps=, sizes=, pointer=.
    """
    if unit == "combination":
        units = combinations(df, keys, order, row_id)
        got = assign_combinations(units, len(keys), slots, **options)
        return staged(expanded(df, keys, got, row_id), "slots")
    return assigned_rows(df, keys, slots, order, row_id, **options).select("row_id", "slot", "case")


def assigned_rows(df: DataFrame, keys: list[str], slots: int, order: list[str], row_id: str = "row_id", **options) -> DataFrame:
    """(row_id, slot, case, t0, ..), staged: row by row, with the rows' tokens beside their slots."""
    flat = tokenise(df, keys, [F.col(row_id).alias("row_id"), *[F.col(o).alias(f"o{i}") for i, o in enumerate(order)]])
    names, by = tokens(keys), [f"o{i}" for i in range(len(order))]
    if (n := flat.count()) > LIMIT:
        raise ValueError(f"{n} rows for a one-task operator; use combinations, components or batches")
    return staged(_run(flat.orderBy(*by, "row_id").select("row_id", *names), len(keys), slots, False, options, True), "slots")


def combinations(df: DataFrame, keys: list[str], order: list[str], row_id: str = "row_id") -> DataFrame:
    """(t0, .., n, at, row_id), staged: distinct key combinations with their rows, and the place and id of the first: made once for any number of slots."""
    flat = tokenise(df, keys, [F.col(row_id).alias("row_id"), *[F.col(o).alias(f"o{i}") for i, o in enumerate(order)]])
    first = F.min(F.struct(*[f"o{i}" for i in range(len(order))], "row_id")).alias("at")
    units = staged(flat.groupBy(*tokens(keys)).agg(F.count("*").alias("n"), first).select(*tokens(keys), "n", "at", "at.row_id"), "units")
    if (n := units.count()) > LIMIT:
        raise ValueError(f"{n} combinations for a one-task operator; use components first")
    return units


def assign_combinations(units: DataFrame, k: int, slots: int, **options) -> DataFrame:
    """units of combinations() -> (row_id, slot, case, t0, .., n), staged."""
    names = [f"t{i}" for i in range(k)]
    got = staged(_run(units.orderBy("at").select("row_id", *names, "n"), k, slots, True, options), "slots")
    return staged(units.select("row_id", *names, "n").join(got, "row_id"), "slots")


def expanded(df: DataFrame, keys: list[str], assigned: DataFrame, row_id: str = "row_id") -> DataFrame:
    """(row_id, slot, case) of rows from their combinations' slots."""
    flat = tokenise(df, keys, [F.col(row_id).alias("row_id")])
    return flat.join(assigned.select(*tokens(keys), "slot", "case"), tokens(keys)).select("row_id", "slot", "case")


def assign_locked(df: DataFrame, keys: list[str], slots: int, order: list[str], batches: int = 4, row_id: str = "row_id", state: State | None = None, **options) -> tuple[DataFrame, State]:
    """((row_id, slot, case), state): workers take turns on one locked state, a batch of consecutive rows each.

    The slots are those of the sequential method. A task holds the tokens of its batch only, so any number of rows can
    be assigned; the state is a table, handed on from batch to batch and to later calls.
    """
    flat = tokenise(df, keys, [F.col(row_id).alias("row_id"), *[F.col(o).alias(f"o{i}") for i, o in enumerate(order)]])
    placed = with_row_id(flat, [*[f"o{i}" for i in range(len(order))], "row_id"], "at")
    n, out = placed.count(), None
    state = state or State.empty(df.sparkSession, slots)
    size = max(1, -(-n // batches))
    for b in range(-(-n // size)):
        got, state = assign_batch(placed.where((F.col("at") >= b * size) & (F.col("at") < (b + 1) * size)), len(keys), slots, state, ["at"], **options)
        out = got if out is None else out.unionByName(got)
    return (df.sparkSession.createDataFrame([], "row_id long, slot int, case int") if out is None else out), state


def assign_optimistic(df: DataFrame, keys: list[str], slots: int, batches: int = 4, workers: int = 4, retries: int = 3, row_id: str = "row_id", **options) -> DataFrame:
    """(row_id, slot, case): workers assign parts of a batch at once from one state, and publish what still holds.

    Each worker runs the method itself (least filled slot, turning key) on a copy of what the state says of its
    rows' values. Values that several workers placed anew in different slots were changed in the meantime for all
    but the first of them: the others' rows with such a value are looked up and assigned again. What the last try leaves
    goes through one worker alone. Loads and the turning pointer are published with each round.
    """
    spark, k = df.sparkSession, len(keys)
    names = tokens(keys)
    flat = staged(tokenise(df, keys, [F.col(row_id).alias("row_id")]).withColumn("b", F.pmod(F.xxhash64("row_id"), F.lit(batches))).withColumn("w", F.pmod(F.xxhash64("row_id", F.lit(1)), F.lit(workers)).cast("int")), "flat")
    state, out = State.empty(spark, slots), []
    for b in range(batches):
        todo = flat.where(F.col("b") == b).drop("b")
        for _ in range(retries):
            proposed = staged(_proposals(_looked_up(todo, k, state), k, slots, state, workers, options), "proposed")
            pairs = _pairs(proposed, names)
            known = state.of(pairs.select("token").distinct())
            split = pairs.groupBy("token").agg(F.min("slot").alias("lo"), F.max("slot").alias("hi"), F.min("w").alias("first"), F.max("w").alias("last")).where("lo <> hi and first <> last")
            rivals = split.join(known, "token", "left_anti").select("token", "first")
            losers = staged(pairs.join(rivals, "token").where("w <> first").select("row_id").distinct(), "losers")
            kept = proposed.join(losers, "row_id", "left_anti")
            out.append(staged(kept.select("row_id", "slot", "case"), "slots"))
            state = _published(state, _pairs(kept, names), out[-1], k, slots)
            todo = todo.join(losers, "row_id", "left_semi")
            if losers.isEmpty():
                break
        else:
            got, state = assign_batch(todo.select("row_id", *names), k, slots, state, **options)
            out.append(got)
    total = spark.createDataFrame([], "row_id long, slot int, case int")
    for o in out:
        total = total.unionByName(o)
    return staged(total, "slots")


def _proposals(looked: DataFrame, k: int, slots: int, state: State, workers: int, options: dict) -> DataFrame:
    """(row_id, t0, .., w, slot, case): each worker's rows in the order of their ids, from the state's loads."""
    sizes, pointer = list(state.sizes), state.pointer
    names = [f"t{i}" for i in range(k)]

    def run(batches):
        held: dict[int, Assigner] = {}
        for b in batches:
            for w, part in b.groupby("w", sort=True):
                a = held.setdefault(int(w), Assigner(k, slots, sizes=list(sizes), pointer=(pointer + int(w)) % k, **options))
                values = _values(part, k)
                _seeded(a, part, values)
                got = [a.assign(v) for v in values]
                yield pd.DataFrame({"row_id": part["row_id"], **{t: part[t] for t in names}, "w": part["w"], "slot": pd.array([s for s, _ in got], "int32"), "case": pd.array([c for _, c in got], "int32")})

    rows = looked.repartition(workers, "w").sortWithinPartitions("w", "row_id")
    return rows.mapInPandas(run, "row_id long, " + ", ".join(f"{t} string" for t in names) + ", w int, slot int, case int")


def _pairs(rows: DataFrame, names: list[str]) -> DataFrame:
    """(row_id, w, slot, token) of the tokens that link."""
    nulls = [null_token(i) for i in range(len(names))]
    return rows.select("row_id", "w", "slot", F.explode(F.array(*names)).alias("token")).where(~F.col("token").isin(nulls))


def _published(state: State, pairs: DataFrame, kept: DataFrame, k: int, slots: int) -> State:
    """The state after rows whose slots stand: a token with another slot than before, or with two, is marked."""
    now = pairs.groupBy("token").agg(F.min("slot").alias("lo"), F.max("slot").alias("hi"))
    was = state.of(now.select("token"))
    slot = F.when((F.col("lo") != F.col("hi")) | (F.coalesce("slot", "lo") != F.col("lo")), F.lit(MARK)).otherwise(F.col("lo"))
    delta = staged(now.join(was, "token", "left").select(F.lit(state.version + 1).alias("version"), "token", slot.cast("int").alias("slot")), "delta")
    counts = {r.slot: r for r in kept.groupBy("slot").agg(F.count("*").alias("n"), F.count_if(F.col("case") == 3).alias("turns")).collect()}  # a row for each slot
    sizes = [n + (counts[s].n if s in counts else 0) for s, n in enumerate(state.sizes)]
    turns = sum(r.turns for r in counts.values())
    return State(state.log.unionByName(delta), sizes, (state.pointer + turns) % k, state.version + 1)


def case_counts(assigned: DataFrame, every: int, row_id: str = "row_id") -> DataFrame:
    """(step, case, rows): how often each case decided, by ranges of row ids."""
    return assigned.groupBy((F.col(row_id) / every).cast("long").alias("step"), "case").agg(F.count("*").alias("rows"))


def assign_file(spark, source: str, target: str, keys: list[str], slots: int, form: str = "csv", **options) -> None:
    """A file in, the same rows with a slot column out, in the file's order."""
    read = spark.read.option("header", "true").csv(source) if form == "csv" else spark.read.format(form).load(source)
    rows = staged(read.withColumn("row_id", F.monotonically_increasing_id()), "file")
    slots_df = assign_sequential(rows, keys, slots, [], **options)
    out = rows.join(slots_df.select("row_id", "slot"), "row_id").drop("row_id")
    (out.write.option("header", "true").csv(target) if form == "csv" else out.write.format(form).save(target))
