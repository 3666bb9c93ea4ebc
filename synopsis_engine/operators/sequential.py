"""Synopses as Python objects: update, merge and evaluate by hand, run as partial states over Arrow batches.

This is the way in for a synopsis of a user's own, and the form of those whose update is a sequence: classic reservoirs,
the cuckoo layout with kicks. It is also the plain single-thread code that speed is compared with.
"""

from __future__ import annotations

import pickle
import random
from collections.abc import Iterable, Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.traits import COMMUTATIVE, MERGEABLE, NONE, Traits


class ObjectSynopsis:
    """One state. Subclasses give update and, if mergeable, merge; state must pickle."""

    traits: Traits = NONE

    def update(self, x) -> None:
        raise NotImplementedError

    def merge(self, other: ObjectSynopsis) -> None:
        raise NotImplementedError

    def result(self):
        raise NotImplementedError

    def update_batch(self, xs: Iterable) -> None:
        """Override with a vectorised form where there is one."""
        for x in xs:
            self.update(x)

    def invert(self, other: ObjectSynopsis) -> None:
        """Takes another state out of this one, if traits say that this is possible."""
        raise NotImplementedError

    def decrement(self, x) -> None:
        """Takes one element out, if traits say that this is possible."""
        raise NotImplementedError

    def ask(self, key):
        """The answer to a request with this key; the whole result unless a subclass says otherwise."""
        return self.result()


REGISTRY: dict[str, type[ObjectSynopsis]] = {}


def register(name: str, cls: type[ObjectSynopsis]) -> None:
    """Makes a class known by name; its traits are taken from the class."""
    if not isinstance(cls.traits, Traits):
        raise TypeError("a synopsis declares its traits")
    REGISTRY[name] = cls


def build_local(make, values: Iterable) -> ObjectSynopsis:
    """State of values without Spark."""
    s = make()
    s.update_batch(values)
    return s


def build(df: DataFrame, scope: list[str], value: str, make, schema: str, rows) -> DataFrame:
    """Results of one state a scope. rows(scope values, state) gives result rows in `schema`.

    A mergeable synopsis has a partial state in each task and merges those of a scope; another one sees all values of
    a scope in one task, in the order given by df.
    """
    cols = df.select(*scope, F.col(value).alias("_x"))
    held = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in cols.schema.fields[:-1])
    state_schema = (held + ", " if held else "") + "_state binary"

    def partial(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        states: dict[tuple, ObjectSynopsis] = {}
        for pdf in batches:
            groups = pdf.groupby(scope, sort=False, dropna=False) if scope else [((), pdf)]
            for key, part in groups:
                states.setdefault(key if isinstance(key, tuple) else (key,), make()).update_batch(part["_x"].tolist())
        yield pd.DataFrame([(*k, pickle.dumps(s)) for k, s in states.items()], columns=[*scope, "_state"])

    def merged(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        states = [pickle.loads(b) for b in pdf["_state"]]
        for s in states[1:]:
            states[0].merge(s)
        return pd.DataFrame(rows(key, states[0]))

    def whole(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame(rows(key, build_local(make, pdf["_x"].tolist())))

    by = scope or ["_one"]
    single = lambda frame: frame if scope else frame.withColumn("_one", F.lit(0))
    if make().traits.mergeable:
        return single(cols.mapInPandas(partial, state_schema)).groupBy(*by).applyInPandas(merged, schema)
    return single(cols).groupBy(*by).applyInPandas(whole, schema)


class Factory:
    """A user's synopsis as a job takes it: makes states, and has their traits."""

    def __init__(self, make, answer: str = "double"):
        self.make, self.answer, self.traits = make, answer, make().traits


def _typed(df: DataFrame, names: list[str]) -> str:
    return "".join(f"`{f.name}` {f.dataType.simpleString()}, " for f in df.schema.fields if f.name in names)


def states(df: DataFrame, scope: list[str], value: str, factory: Factory, names: dict[str, str]) -> DataFrame:
    """scope, state (pickled): partial states of a mergeable synopsis, merged by scope; of another one, a state of all
    values of a scope in the order of ts."""
    make, mergeable = factory.make, factory.traits.mergeable
    ts = names["ts"]
    cols = df.select(*scope, F.col(value).alias("_x"), F.col(ts).alias("_ts")) if scope else df.select(F.lit(0).alias("_one"), F.col(value).alias("_x"), F.col(ts).alias("_ts"))
    by = scope or ["_one"]
    schema = _typed(cols, by) + "state binary"

    def partial(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held: dict[tuple, ObjectSynopsis] = {}
        for pdf in batches:
            for key, part in pdf.groupby(by, sort=False, dropna=False):
                held.setdefault(key, make()).update_batch(part["_x"].tolist())
        yield pd.DataFrame([(*k, pickle.dumps(s)) for k, s in held.items()], columns=[*by, "state"])

    def whole(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        state = build_local(make, pdf.sort_values("_ts", kind="stable")["_x"].tolist())
        return pd.DataFrame([(*key, pickle.dumps(state))], columns=[*by, "state"])

    if mergeable:
        return merged_states(cols.mapInPandas(partial, schema), by).drop("_one")
    return cols.groupBy(*by).applyInPandas(whole, schema).drop("_one")


def merged_states(parts: DataFrame, scope: list[str]) -> DataFrame:
    """The states of a scope as one: partial states are few, one a task and scope."""

    def merge(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        first, *rest = (pickle.loads(b) for b in pdf["state"])
        for s in rest:
            first.merge(s)
        return pd.DataFrame([(*key, pickle.dumps(first))], columns=[*scope, "state"])

    rows = parts.select(*scope, "state")
    return rows.groupBy(*scope).applyInPandas(merge, rows.schema)


def asked(held: DataFrame, located: DataFrame, on: list[str], key: str, answer: str) -> DataFrame:
    """Located requests with estimate, what the state of their scope says to the key: a state goes to the requests of its scope."""
    out = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in located.schema.fields) + f", estimate {answer}"
    columns = located.columns

    def one(_: tuple, requests: pd.DataFrame, states: pd.DataFrame) -> pd.DataFrame:
        state = pickle.loads(states["state"].iloc[0]) if len(states) else None
        values = [None if state is None else state.ask(k) for k in requests[key].tolist()]
        return requests[columns].assign(estimate=pd.Series(values, index=requests.index, dtype=object))

    return located.groupBy(*on).cogroup(held.groupBy(*on)).applyInPandas(one, out)


def members(df: DataFrame, key: str, state: bytes, name: str = "member") -> DataFrame:
    """df with whether the pickled membership state holds key. The state is of fixed size, so every task gets it."""

    def ask(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        s = pickle.loads(state)
        for pdf in batches:
            yield pdf.assign(**{name: [s.contains(x) for x in pdf[key]]})

    held = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in df.schema.fields)
    return df.mapInPandas(ask, f"{held}, {name} boolean")


class ClassicReservoir(ObjectSynopsis):
    """The i-th element replaces a random slot with probability size / i; states merge by drawing in proportion to what
    each has seen."""

    traits = MERGEABLE

    def __init__(self, size: int, seed: int = 42):
        self.size, self.seen, self.rows, self.rng = size, 0, [], random.Random(seed)

    def update(self, x) -> None:
        self.seen += 1
        if len(self.rows) < self.size:
            self.rows.append(x)
        elif (at := self.rng.randrange(self.seen)) < self.size:
            self.rows[at] = x

    def merge(self, other: ClassicReservoir) -> None:
        if self.size != other.size:
            raise ValueError("only states of equal parameters merge")
        a, b, na, nb, out = self.rows[:], other.rows[:], self.seen, other.seen, []
        self.rng.shuffle(a)
        other.rng.shuffle(b)
        while len(out) < self.size and (a or b):
            from_a = bool(a) and (not b or self.rng.randrange(na + nb) < na)
            out.append((a if from_a else b).pop())
            na, nb = (na - 1, nb) if from_a else (na, nb - 1)
        self.rows, self.seen = out, self.seen + other.seen

    def result(self):
        return self.rows


class ClassicBiasedReservoir(ClassicReservoir):
    """A newcomer always enters and throws out a random slot with probability of how full the sample is."""

    def update(self, x) -> None:
        self.seen += 1
        if self.rng.random() < len(self.rows) / self.size:
            self.rows[self.rng.randrange(len(self.rows))] = x
        else:
            self.rows.append(x)


class CuckooLayout(ObjectSynopsis):
    """Buckets of slots; a full pair of buckets kicks fingerprints on. What finds no place is kept in an overflow list, so
    there is never a false negative."""

    traits = Traits(mergeable=True, invertible=True)

    def __init__(self, fp_bits: int = 8, slots: int = 8, buckets: int = 1 << 15, max_kicks: int = 500, seed: int = 42):
        self.fp_bits, self.slots, self.n, self.max_kicks = fp_bits, slots, buckets, max_kicks
        self.table: dict[int, list[int]] = {}
        self.over: list[tuple[int, int]] = []
        self.rng = random.Random(seed)

    def _place(self, x) -> tuple[int, int]:
        import hashlib

        d = hashlib.md5(str(x).encode()).hexdigest()
        return int(d[:8], 16) % self.n, int(d[8:16], 16) % ((1 << self.fp_bits) - 1) + 1

    def _other(self, i: int, fp: int) -> int:
        return i ^ fp * 0x5BD1E995 % self.n

    def update(self, x) -> None:
        self._insert(*self._place(x))

    def _insert(self, i: int, fp: int) -> None:
        for b in (i, self._other(i, fp)):
            if len(self.table.setdefault(b, [])) < self.slots:
                self.table[b].append(fp)
                return
        for _ in range(self.max_kicks):
            at = self.rng.randrange(self.slots)
            self.table[i][at], fp = fp, self.table[i][at]
            i = self._other(i, fp)
            if len(self.table.setdefault(i, [])) < self.slots:
                self.table[i].append(fp)
                return
        self.over.append((i, fp))

    def merge(self, other: CuckooLayout) -> None:
        for i, fps in other.table.items():
            for fp in fps:
                self._insert(i, fp)
        self.over += other.over

    def contains(self, x) -> bool:
        i, fp = self._place(x)
        j = self._other(i, fp)
        return fp in self.table.get(i, ()) or fp in self.table.get(j, ()) or any(f == fp and b in (i, j) for b, f in self.over)

    def remove(self, x) -> bool:
        i, fp = self._place(x)
        for b in (i, self._other(i, fp)):
            if fp in self.table.get(b, ()):
                self.table[b].remove(fp)
                return True
        return False

    def result(self):
        return self.contains


class MinMax(ObjectSynopsis):
    """A user's synopsis as an example: least and greatest value."""

    traits = COMMUTATIVE

    def __init__(self):
        self.lo = self.hi = None

    def update(self, x) -> None:
        if x is not None:
            self.lo = x if self.lo is None else min(self.lo, x)
            self.hi = x if self.hi is None else max(self.hi, x)

    def merge(self, other: MinMax) -> None:
        for x in (other.lo, other.hi):
            self.update(x)

    def result(self):
        return self.lo, self.hi


register("minmax", MinMax)
