"""Stored facts: where they come from, how they look to the engine, and how a lookup is answered."""

from __future__ import annotations

import threading
import warnings
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .lang import Atom, Var
from .ordering import Relation

#: A side of a join is broadcast up to this many rows; counts are known before the join is built.
BROADCAST_ROWS = 100_000
#: Known values of an argument up to this number reach the scan one by one, more of them as their least and greatest.
PUSH_VALUES = 32


@dataclass
class FragmentedRelation:
    """A relation kept in pieces: horizontal ones hold its rows, vertical ones its columns with a shared key."""

    horizontal: list[DataFrame] | None = None
    vertical: list[DataFrame] | None = None
    key: str | list[str] | None = None

    def whole(self) -> DataFrame:
        if (self.horizontal is None) == (self.vertical is None):
            raise ValueError("either horizontal or vertical fragments")
        if self.horizontal is not None:
            out = self.horizontal[0]
            for part in self.horizontal[1:]:
                out = out.unionByName(part)
            return out
        if self.key is None:
            raise ValueError("vertical fragments need a key")
        out = self.vertical[0]
        for part in self.vertical[1:]:
            out = out.join(part, self.key)
        return out


class FactCatalog:
    """Named stored relations.  A row with a null in a used argument is no fact."""

    def __init__(self, spark: SparkSession, cache: bool = False) -> None:
        self.spark, self.cache = spark, cache
        self._frames: dict[str, DataFrame] = {}
        self._ready: dict[tuple, DataFrame] = {}
        self._near: dict[int, list] = {}
        self.near_lock = threading.RLock()

    def add(self, name: str, df: DataFrame | FragmentedRelation) -> FactCatalog:
        frame = df.whole() if isinstance(df, FragmentedRelation) else df
        for f in frame.schema.fields:
            if isinstance(f.dataType, (T.FloatType, T.DoubleType)):
                warnings.warn(f"{name}.{f.name} is floating point: arguments are compared for equality", stacklevel=2)
        self._frames[name] = frame
        self._ready = {k: v for k, v in self._ready.items() if k[0] != name}
        return self

    def from_parquet(self, name: str, path: str, *columns: str) -> FactCatalog:
        return self.from_files(name, path, "parquet", *columns)

    def from_files(self, name: str, path: str, form: str, *columns: str, **options) -> FactCatalog:
        df = self.spark.read.format(form).load(path, **options)
        return self.add(name, df.select(*columns) if columns else df)

    def from_table(self, name: str, table: str, *columns: str) -> FactCatalog:
        df = self.spark.table(table)
        return self.add(name, df.select(*columns) if columns else df)

    from_view = from_table

    def from_sql(self, name: str, sql: str) -> FactCatalog:
        return self.add(name, self.spark.sql(sql))

    def from_rows(self, name: str, schema: str, rows: list[tuple]) -> FactCatalog:
        return self.add(name, self.spark.createDataFrame(rows, schema))

    def copy(self) -> FactCatalog:
        out = FactCatalog(self.spark, self.cache)
        out._frames = dict(self._frames)
        out._ready, out._near, out.near_lock = dict(self._ready), self._near, self.near_lock
        return out

    def __contains__(self, name: str) -> bool:
        return name in self._frames

    def frame(self, name: str) -> DataFrame:
        if name not in self._frames and name.endswith("_stored"):
            name = name[:-7]
        return self._frames[name]

    def schemas(self) -> dict[str, list[T.DataType]]:
        return {n: [f.dataType for f in df.schema.fields] for n, df in self._frames.items()}

    def facts(self, name: str, types: list[T.DataType]) -> DataFrame:
        """Columns a0, a1, ... of the inferred types, rows with nulls left out."""
        key = (name, tuple(t.simpleString() for t in types))
        if key not in self._ready:
            df = self.frame(name)
            df = df.select(*[F.col(f"`{c}`").cast(t).alias(f"a{i}") for i, (c, t) in enumerate(zip(df.columns, types, strict=True))]).dropna()
            self._ready[key] = df.persist() if self.cache else df
        return self._ready[key]

    def _kept(self, facts: DataFrame) -> list:
        """What is known of a frame of facts: itself, its count, its rows here."""
        return self._near.setdefault(id(facts), [facts, None, None])

    def counted(self, facts: DataFrame) -> int:
        own = self._kept(facts)
        if own[1] is None:
            own[1] = facts.count()
        return own[1]

    def table(self, facts: DataFrame) -> pa.Table:
        own = self._kept(facts)
        if own[2] is None:
            own[2] = facts.toArrow()
        return own[2]

    def stats(self, name: str) -> Relation:
        """Rows and distinct values per position (approximate ones: they only steer the order of literals)."""
        df = self.frame(name)
        row = df.agg(F.count("*"), *[F.approx_count_distinct(f"`{c}`") for c in df.columns]).first()
        return Relation(row[0], tuple(row[1:]))

    def release(self) -> None:
        for df in self._ready.values():
            df.unpersist()
        self._ready.clear()
        self._near.clear()


def column(v: Var) -> str:
    return f"v_{v.name}"


def paired(frame: DataFrame, facts: DataFrame, small: bool) -> DataFrame:
    """Every row of frame with every fact, where they share no variable: the side of few rows goes to the tasks of the other.

    A relation asked with nothing given meets the one row of its goal; two large sides that share nothing are refused."""
    if small or frame.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS:
        return facts.crossJoin(F.broadcast(frame)).select(*frame.columns, *facts.columns)
    if facts.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS:
        return frame.crossJoin(F.broadcast(facts))
    raise ValueError(f"two sides of over {BROADCAST_ROWS} rows share no variable")


class FactAccess:
    """Answers lookups from the catalog and counts them."""

    def __init__(self, catalog: FactCatalog, types: dict[str, list[T.DataType]]) -> None:
        self.catalog, self.types = catalog, types
        self.accesses = 0

    def relation(self, atom: Atom, facts: DataFrame | None = None) -> DataFrame:
        """The facts of an atom with a column per variable; repeated variables filter.  facts: what stands for the whole relation."""
        facts = self.catalog.facts(atom.pred, self.types[atom.pred]) if facts is None else facts
        first: dict[Var, int] = {}
        for i, t in enumerate(atom.terms):
            if t in first:
                facts = facts.filter(F.col(f"a{first[t]}") == F.col(f"a{i}"))
            else:
                first[t] = i
        return facts.selectExpr(*[f"a{i} as `{column(v)}`" for v, i in first.items()])

    def pushed(self, facts: DataFrame, atom: Atom, values: dict[Var, list]) -> DataFrame:
        """facts without rows that none of the known values of an argument can meet.

        The filter reaches the scan of the store, where sorted or bucketed files are skipped; cached facts are looked through anyway."""
        if self.catalog.cache:
            return facts
        for v in dict.fromkeys(atom.vars):
            own = values.get(v)
            if own and not any(isinstance(x, float) for x in own):
                c = F.col(f"`{column(v)}`")
                facts = facts.filter(c.isin(own) if len(own) <= PUSH_VALUES else c.between(min(own), max(own)))
        return facts

    def extend(self, frame: DataFrame, known: set[Var], atoms: tuple[Atom, ...], small: bool, whole: DataFrame | None = None, values: dict[Var, list] | None = None) -> DataFrame:
        """frame joined with the facts of atoms on the variables it knows; one multi-way join for a conjunction.

        values: for some variables, all values that frame can hold."""
        rest, known = list(atoms), set(known)
        while rest:
            atom = max(rest, key=lambda a: sum(v in known for v in a.vars))
            rest.remove(atom)
            facts, on = self.pushed(self.relation(atom, whole), atom, values or {}), [column(v) for v in atom.vars if v in known]
            left = F.broadcast(frame) if small else frame
            if on:
                frame = left.join(facts, on, "left_semi" if set(atom.vars) <= known and not small else "inner")
            else:
                frame = paired(frame, facts, small)
            known |= set(atom.vars)
            small = False
        return frame

    def without(self, frame: DataFrame, atom: Atom) -> DataFrame:
        """Rows of frame for which the facts of a negated atom hold nothing."""
        return frame.join(self.relation(atom).distinct(), [column(v) for v in atom.vars], "left_anti")
