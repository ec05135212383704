"""Set-oriented evaluation of a compiled tree in supersteps of DataFrames.

For each lead the ledger holds goals (given rows seen), found (given and sought values) and, for each node the lead
stands for, tickets: where an answer has to go on.  A ticket has the goal's key columns and a column for each
variable that is still needed.  One superstep works on all waiting asks and replies:

    new tickets  = asks not seen before          new goals = their keys not seen before
    new found    = replies not seen before, or what the store answers to new goals of a stored lead
    sent on      = new tickets x found before  +  all tickets x new found  +  branches opened for new goals

so that every pair of ticket and answer is met once.  It ends when nothing is waiting.

Frames are DataFrames, or Arrow tables in the driver while facts and messages are few (near.py): a superstep whose
frames are all tables needs no Spark job.  What grows too large for that goes on as DataFrames.
"""

from __future__ import annotations

import json
import time
from collections import defaultdict, deque
from concurrent.futures import FIRST_COMPLETED, Future, ThreadPoolExecutor, wait
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_type

from .catalog import BROADCAST_ROWS, FactAccess, FactCatalog, column
from .lang import Atom, Const, Term, Var
from .near import NEAR_ROWS, Frame, NearFacts, as_frame, distinct, indexed, joined
from .program import Program, const_type
from .store import LOCAL_ROWS, TAIL_ROWS, Delta, Held, Settler, tuples, union
from .tree import Node, PlanTree


@dataclass(frozen=True)
class EvalConfig:
    """How a pattern is compiled and evaluated.

    granularity: set (whole inboxes), batch (`batch` rows of each inbox a superstep), tuple (one row), sequential (one
    lead a superstep).  parallelism: which frames share a Spark job: fused (all of a superstep), lead, inbox, channel.
    inline_stored answers stored leads inside the superstep of whoever asks, as one join with the facts.  share_scans composes
    the waiting goals of all leads of one stored predicate into a single pass over its facts.  overlap, with a bound of
    max_concurrent store queries, lets them run while other leads route what is there already.  save_to and save_every
    leave the ledger and the inboxes behind after every so many supersteps, to resume from.  tail, with inlined stored leads:
    rules that end in their own head's predicate hand goals on (api.handed_on) instead of opening a goal for each.
    """

    ordering: str = "grounded_first"
    inline_stored: bool = False
    granularity: str = "set"
    batch: int | None = None
    parallelism: str = "fused"
    memo: bool = True
    compose: bool = True
    conjunctive: bool = True
    scheduler: str = "fifo"
    max_concurrent: int = 0
    overlap: bool = True
    share_scans: bool = False
    dedupe: bool = True
    keep_stored_tickets: bool = True
    metrics: str = "basic"
    compact_every: int = 8
    max_supersteps: int = 10_000
    max_rows: int | None = None
    local_rows: int = LOCAL_ROWS
    workers: int = 4
    stop_at_first: bool = False
    save_to: str | None = None
    save_every: int = 1
    tail: bool = False


class Overflow(RuntimeError):
    """A guard of the configuration was reached; nothing is cut silently."""


COMPARE = {
    "eq": lambda a, b: a == b,
    "ne": lambda a, b: a != b,
    "lt": lambda a, b: a < b,
    "le": lambda a, b: a <= b,
    "gt": lambda a, b: a > b,
    "ge": lambda a, b: a >= b,
}


def value_of(t: Term) -> Column:
    return F.lit(t.value) if isinstance(t, Const) else F.col(column(t))


def apply_steps(frame: DataFrame, steps: list[Atom], access: FactAccess) -> DataFrame:
    """Comparisons filter or bind a variable; negated literals anti-join."""
    for a in steps:
        if not a.builtin:
            frame = access.without(frame, a)
            continue
        known = set(frame.columns)
        free = [t for t in a.terms if isinstance(t, Var) and column(t) not in known]
        if free:
            other = a.terms[1] if a.terms[0] == free[0] else a.terms[0]
            frame = frame.withColumn(column(free[0]), value_of(other))
        else:
            test = COMPARE[a.pred](*map(value_of, a.terms))
            frame = frame.filter(~test if a.negated else test)
    return frame


@dataclass
class Template:
    """Column names of a node: key, sought, payload of its tickets."""

    key: list[str]
    given: dict[Var, str]
    sought: dict[Var, str]
    payload: list[Var]


def templates(tree: PlanTree) -> dict[int, Template]:
    out = {}
    for n in tree.nodes:
        slots = n.pattern.slots()
        given = {v: c for v, c in slots.items() if v in n.pattern.given}
        sought = {v: c for v, c in slots.items() if v not in n.pattern.given}
        parent = tree[n.parent].pattern.given_vars if n.parent is not None else ()
        payload = [v for v in dict.fromkeys((*parent, *tree.carry_vars(n))) if v not in given]
        out[n.id] = Template(list(given.values()) or ["k0"], given, sought, payload)
    return out


class AccessScheduler:
    """Which stored leads may query the store in this superstep, most promising first."""

    def __init__(self, policy: str, max_concurrent: int, stats) -> None:
        self.policy, self.max_concurrent, self.stats = policy, max_concurrent, stats
        self.high_water = 0

    def pick(self, waiting: dict[int, int], tree: PlanTree) -> list[int]:
        """waiting: asks per stored lead.  Larger estimated answers first: the number of asks, or rows per ask times it."""
        def rank(lead: int) -> float:
            if self.policy == "fifo":
                return 0.0
            if self.policy == "most_asks":
                return -waiting[lead]
            p = tree[lead].pattern
            own = self.stats(p.pred)
            given = [i for i, t in enumerate(p.atoms[0].terms) if t in p.given]
            share = own.rows
            for i in given:
                share /= max(1, own.ndv[i])
            return -waiting[lead] * share

        order = sorted(waiting, key=lambda a: (rank(a), a))
        picked = order[: self.max_concurrent] if self.max_concurrent else order
        self.high_water = max(self.high_water, len(picked))
        return picked


@dataclass
class Metrics:
    rows: list[tuple] = field(default_factory=list)

    def add(self, step: int, lead: int, node: int, measure: str, value: float) -> None:
        self.rows.append((step, lead, node, measure, float(value)))

    def total(self, measure: str) -> float:
        return sum(r[4] for r in self.rows if r[3] == measure)

    def frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(self.rows, "step int, lead int, node int, measure string, value double")


class Evaluation:
    """One evaluation: ledger, inboxes and the superstep."""

    def __init__(self, spark: SparkSession, program: Program, tree: PlanTree, catalog: FactCatalog, config: EvalConfig) -> None:
        self.spark, self.program, self.tree, self.config = spark, program, tree, config
        self.access = FactAccess(catalog, program.types)
        self.shape = templates(tree)
        self.metrics = Metrics()
        self.settler = Settler(spark, config.local_rows)
        self.scheduler = AccessScheduler(config.scheduler, config.max_concurrent, catalog.stats)
        self.tickets: dict[int, Held] = {}
        self.goals: dict[int, Held] = {}
        self.found: dict[int, Held] = {}
        self.asks: dict[int, list[Frame]] = defaultdict(list)
        self.replies: dict[int, list[Frame]] = defaultdict(list)
        self.step = 0
        self.turn = 0
        self.access_seconds = 0.0
        self.routed_meanwhile = 0
        self.sifted: dict[tuple[str, int], int] = {}  # messages left in an inbox when it was last sifted
        self.pending: dict[int, Future] = {}
        self.pool: ThreadPoolExecutor | None = None
        self.types = self._types()
        self.near = NearFacts(self.access, tuple(dict.fromkeys(a.pred for n in tree.nodes if n.stored for a in n.pattern.atoms))) if self._may_be_near() else None

    def _may_be_near(self) -> bool:
        """Whether small supersteps need no jobs: whole inboxes or parts of them in plain rules over facts that are cached anyway."""
        c = self.config
        plain = c.parallelism == "fused" and c.dedupe and c.memo and c.compose and c.metrics == "basic" and not (c.share_scans or c.max_concurrent or c.save_to)
        return plain and self.access.catalog.cache and not any(steps for n in self.tree.nodes for b in n.branches for steps in b.steps)

    # schemas
    def _types(self) -> dict[int, dict[Var, T.DataType]]:
        """Type of each variable of each node's surroundings (its branch)."""
        out = {}
        for n in self.tree.nodes:
            own: dict[Var, T.DataType] = {}
            family = [n]
            if n.parent is not None:
                family += [self.tree[n.parent], *(self.tree[c] for c in self.tree.branch_of(n).children)]
            for m in family:
                for a in m.pattern.atoms:
                    for v, t in zip(a.terms, self.program.types[a.pred], strict=True):
                        own.setdefault(v, t)
            if n.parent is not None:
                for steps in self.tree.branch_of(n).steps:
                    for a in steps:
                        if a.pred == "eq":
                            known = [own.get(t) if isinstance(t, Var) else None for t in a.terms]
                            kinds = [k or (const_type(t.value) if isinstance(t, Const) else None) for k, t in zip(known, a.terms, strict=True)]
                            for t in a.terms:
                                if isinstance(t, Var) and t not in own:
                                    own[t] = next(k for k in kinds if k is not None)
            out[n.id] = own
        return out

    def key_fields(self, n: int) -> list[T.StructField]:
        s, types = self.shape[n], self.types[n]
        return [T.StructField(c, types[v]) for v, c in s.given.items()] or [T.StructField("k0", T.IntegerType())]

    def goal_schema(self, lead: int) -> T.StructType:
        return T.StructType(self.key_fields(lead))

    def found_schema(self, lead: int) -> T.StructType:
        return T.StructType(self.key_fields(lead) + [T.StructField(c, self.types[lead][v]) for v, c in self.shape[lead].sought.items()])

    def ticket_schema(self, n: int) -> T.StructType:
        return T.StructType(self.key_fields(n) + [T.StructField(column(v), self.types[n][v]) for v in self.shape[n].payload])

    @staticmethod
    def shaped(df: Frame, schema: T.StructType, sources: dict[str, str] | None = None) -> Frame:
        """The columns of schema, each from the column that sources names (its own name if none; a missing key is 0)."""
        sources = sources or {}
        if isinstance(df, pa.Table):
            at = [(sources.get(f.name, f.name), to_arrow_type(f.dataType)) for f in schema.fields]
            return pa.table([df[c].cast(t) if c in df.column_names else pa.array([0] * df.num_rows, t) for c, t in at], names=schema.names)
        own = {c.lower() for c in df.columns}

        def spelled(f: T.StructField) -> str:
            source = sources.get(f.name, f.name)
            value = f"`{source}`" if source.lower() in own else "0"
            return f"cast({value} as {f.dataType.simpleString()}) as `{f.name}`"

        return df.selectExpr(*map(spelled, schema.fields))

    def held(self, book: dict[int, Held], i: int, schema: T.StructType) -> Held:
        if i not in book:
            book[i] = Held(self.spark, schema, self.config.local_rows, NEAR_ROWS if self.near is not None and self.near.tables else TAIL_ROWS)
        return book[i]

    # sending
    def send_ask(self, frame: Frame, n: Node, small: bool, values: dict[Var, list] | None = None) -> None:
        """frame: a column for each live variable, on its way to node n; values: see FactAccess.extend()."""
        s = self.shape[n.id]
        if n.stored and self.config.inline_stored:
            need = set(n.pattern.given) | set(s.payload)
            near = isinstance(frame, pa.Table)
            known = [v for v in need if column(v) in (frame.column_names if near else frame.columns)]
            if near:
                got = self.near.extend(frame.select([column(v) for v in known]) if known else frame, set(known), n.pattern.atoms)
                if got is not None:
                    self.access.accesses += 1
                    self.go_on(got, n, False)
                    return
                frame = as_frame(self.spark, frame)
            frame = self.access.extend(frame.select(*[column(v) for v in known]) if known else frame, set(known), n.pattern.atoms, small, values=values)
            self.access.accesses += 1
            self.go_on(frame, n, False, values)
            return
        if not isinstance(frame, pa.Table) or frame.num_rows:
            self.asks[n.id].append(self.shaped(frame, self.ticket_schema(n.id), {c: column(v) for v, c in s.given.items()}))

    def send_reply(self, frame: Frame, lead: int) -> None:
        s = self.shape[lead]
        if not isinstance(frame, pa.Table) or frame.num_rows:
            self.replies[lead].append(self.shaped(frame, self.found_schema(lead), {c: column(v) for v, c in (s.given | s.sought).items()}))

    def go_on(self, frame: Frame, n: Node, small: bool, values: dict[Var, list] | None = None) -> None:
        """frame: live variables just after node n; passes to the next node or the parent's lead."""
        if n.parent is None:
            return
        branch = self.tree.branch_of(n)
        if not isinstance(frame, pa.Table):
            frame = apply_steps(frame, branch.steps[n.position + 1], self.access)
        after = self.tree.next(n)
        if after is None:
            self.send_reply(frame, n.parent)
        else:
            self.send_ask(frame, after, small, values)

    def known_values(self, columns: dict[Var, str], delta: Delta | None) -> dict[Var, list]:
        """The values of a local delta's columns, for scans that can use them."""
        if self.access.catalog.cache or delta is None or delta.table is None or not delta.count:
            return {}
        return {v: list({x for x in delta.table.column(c).to_pylist() if x is not None}) for v, c in columns.items() if c in delta.table.column_names}

    def open(self, lead: Node, goals: Delta) -> None:
        s, small = self.shape[lead.id], goals.count <= BROADCAST_ROWS
        if self._near(goals):
            frame = goals.table.select(list(s.given.values())).rename_columns([column(v) for v in s.given]) if s.given else goals.table
            for branch in lead.branches:
                if branch.children:
                    self.send_ask(frame, self.tree[branch.children[0]], small)
                else:
                    self.send_reply(frame, lead.id)
            return
        frame = goals.frame.selectExpr(*[f"`{c}` as `{column(v)}`" for v, c in s.given.items()]) if s.given else goals.frame
        values = self.known_values(s.given, goals)
        for branch in lead.branches:
            ready = apply_steps(frame, branch.steps[0], self.access)
            if branch.children:
                self.send_ask(ready, self.tree[branch.children[0]], small, values)
            else:
                self.send_reply(ready, lead.id)

    def _near(self, rows: Delta | Held) -> bool:
        """Whether rows may be worked on here."""
        return self.near is not None and bool(self.near.tables) and (rows.table is not None if isinstance(rows, Delta) else rows.local)

    def _pair_near(self, n: Node, had: Delta | Held, answers: Delta | Held) -> bool:
        """pair() in the driver; False, with nothing sent, if too many rows would come of it."""
        tickets, found = (x.table if isinstance(x, Delta) else x.table() for x in (had, answers))
        s, own = self.shape[n.id], self.shape[n.lead]
        lead_columns = {**s.given, **s.sought}
        covered = self.tree.covered(n)
        if covered:
            at = dict(zip(n.pattern.atoms[0].terms, self.tree[n.lead].pattern.atoms[0].terms, strict=True))
            found = found.select([own.sought[at[v]] for v in lead_columns]).rename_columns(list(lead_columns.values()))
        # what is remembered only grows at its end, so an index of it stays right
        if isinstance(had, Held):
            met = indexed(had.index, "tickets", tickets, found, s.key)
        elif isinstance(answers, Held):
            met = indexed(answers.index, n.id if covered else "found", found, tickets, s.key)
        else:
            met = joined(tickets, found, s.key)
        if met is None:
            return False
        self.go_on(met.select([*lead_columns.values(), *[column(v) for v in s.payload]]).rename_columns([column(v) for v in (*lead_columns, *s.payload)]), n, False)
        return True

    def pair(self, n: Node, had: Delta | Held, answers: Delta | Held, small_tickets: bool, small_found: bool, fresh: Delta | None = None, news: Delta | None = None) -> None:
        """Tickets meet answers; fresh and news are the deltas that they come from, if they do."""
        if n.parent is None:
            return
        if self._near(had) and self._near(answers) and self._pair_near(n, had, answers):
            return
        tickets, found = (x.frame if isinstance(x, Delta) else x.frame() for x in (had, answers))
        s, own = self.shape[n.id], self.shape[n.lead]
        lead_columns = {**s.given, **s.sought}
        told = dict(lead_columns)  # the column of an answer that has a variable's value
        if self.tree.covered(n):
            at = dict(zip(n.pattern.atoms[0].terms, self.tree[n.lead].pattern.atoms[0].terms, strict=True))
            told = {v: own.sought[at[v]] for v in lead_columns}
            found = found.selectExpr(*[f"`{told[v]}` as `{c}`" for v, c in lead_columns.items()])
        if small_found:
            found = F.broadcast(found)
        elif small_tickets:
            tickets = F.broadcast(tickets)
        met = tickets.join(found, s.key)
        frame = met.selectExpr(*[f"`{c}` as `{column(v)}`" for v, c in lead_columns.items()], *[f"`{column(v)}`" for v in s.payload])
        values = self.known_values({v: column(v) for v in s.payload} | s.given, fresh) | self.known_values(told, news)
        self.go_on(frame, n, small_found and small_tickets, values)

    # deduplication
    def new_rows(self, rows: DataFrame, seen: Held | None, on: list[str]) -> DataFrame:
        rows = rows.distinct()
        if not self.config.dedupe or seen is None or not seen.count:
            return rows
        old = seen.frame()
        if seen.count <= BROADCAST_ROWS:
            old = F.broadcast(old)
        return rows.join(old, on, "left_anti")

    # one superstep
    def waiting(self) -> set[int]:
        return {self.tree[n].lead for n, a in self.asks.items() if a} | {a for a, r in self.replies.items() if r}

    def superstep(self) -> dict[int, int]:
        """Works on the inboxes; returns rows added per lead."""
        cfg, tree = self.config, self.tree
        self.step += 1
        arrived = self._arrived()
        active = self._chosen(self.waiting())
        asks, replies = {}, {}
        for n in list(self.asks):
            if tree[n].lead in active and self.asks[n]:
                asks[n] = self.asks.pop(n)
        for a in list(self.replies):
            if a in active and self.replies[a]:
                replies[a] = self.replies.pop(a)
        if cfg.parallelism == "channel":
            asks, replies = self._settle_channels(asks, replies)
        if cfg.granularity in ("tuple", "batch"):
            asks, replies = self._take(asks, replies, 1 if cfg.granularity == "tuple" else cfg.batch or 1)
        if cfg.metrics == "full":
            busy = set()
            for kind, box in (("asks", asks), ("replies", replies)):
                for i, frames in box.items():
                    n = union(frames).distinct().count()
                    self.metrics.add(self.step, tree[i].lead, i, kind, n)
                    busy |= {tree[i].lead} if n else set()
            for lead in busy:
                self.metrics.add(self.step, lead, lead, "busy", 1)
        if not asks and not replies:
            if not arrived:
                return {}
            self._commit(arrived, {})
            return self._added(arrived)
        done = self._few(asks, replies)
        if done is None:
            asks, replies = ({i: [as_frame(self.spark, f) for f in frames] for i, frames in box.items()} for box in (asks, replies))
            done = self._many(asks, replies)
        opened = {k[1]: d for k, d in done.items() if k[0] == "goal"}
        goals = {lead: d for lead, d in opened.items() if tree[lead].stored and d.count}
        if cfg.overlap and cfg.max_concurrent:
            self._start_fetch(goals)
            self.routed_meanwhile += sum(d.count for (kind, i), d in done.items() if self.pending and not tree[i].stored)
        else:
            done |= self._fetch(goals)
        done |= arrived
        self._commit(done, opened)
        return self._added(done)

    def _start_fetch(self, goals: dict[int, Delta]) -> None:
        """Queries the store beside the supersteps; what it says comes in as replies do, by _arrived()."""
        self.pool = self.pool or ThreadPoolExecutor(self.config.max_concurrent)
        for lead, d in goals.items():
            self.pending[lead] = self.pool.submit(self._fetch, {lead: d})
        running = len(self.pending)
        self.scheduler.high_water = max(self.scheduler.high_water, running)

    def _arrived(self) -> dict:
        """Answers of store queries that have ended; if nothing else waits, the next one to end is awaited."""
        if self.pending and not self.waiting() - set(self.pending):
            wait(self.pending.values(), return_when=FIRST_COMPLETED)
        done: dict = {}
        for lead in [a for a, f in self.pending.items() if f.done()]:
            done |= self.pending.pop(lead).result()
        return done

    def _few(self, asks: dict, replies: dict) -> dict | None:
        """A small superstep: its messages pass through the driver (a bounded number), where they meet the local ledger."""
        cfg, tree = self.config, self.tree
        held = [self.tickets.get(n) for n in asks] + [self.found.get(a) for a in replies] + [self.goals.get(tree[n].lead) for n in asks]
        if cfg.parallelism != "fused" or not cfg.dedupe or any(h is not None and not h.local for h in held):
            return None
        waiting = {("ticket", n): f for n, f in asks.items()} | {("found", a): f for a, f in replies.items()}
        raw = self._here(waiting)
        if raw is None and self.settler.expect_small:
            raw = self.settler.few({k: union([as_frame(self.spark, f) for f in frames]) for k, frames in waiting.items()})
        if raw is None:
            return None
        done: dict = {}
        keys: dict[int, dict[tuple, None]] = defaultdict(dict)
        for (kind, i), d in raw.items():
            book = self.tickets if kind == "ticket" else self.found
            rows, known, at = tuples(d.table), book[i].seen() if i in book else set(), {}
            for k, row in enumerate(rows):
                if row not in known:
                    at.setdefault(row, k)
            done[kind, i] = d.only(rows, list(at.values()))
            if kind == "ticket" and not tree.covered(tree[i]):
                keys[tree[i].lead].update(dict.fromkeys(row[: len(self.shape[i].key)] for row in at))
        for lead, own in keys.items():
            forget = tree[lead].stored and not cfg.memo
            known = self.goals[lead].seen() if lead in self.goals and not forget else set()
            new = [row for row in own if row not in known]
            schema = self.goal_schema(lead)
            columns = zip(*new, strict=True) if new else [[] for _ in schema.fields]
            table = pa.table([pa.array(list(c), to_arrow_type(f.dataType)) for c, f in zip(columns, schema.fields, strict=True)], names=schema.names)
            done["goal", lead] = Delta(self.spark, schema, len(new), table=table)
        return done

    def _here(self, waiting: dict[tuple, list[Frame]]) -> dict[tuple, Delta] | None:
        """The waiting messages, if all are tables and few."""
        frames = [f for own in waiting.values() for f in own]
        if not all(isinstance(f, pa.Table) for f in frames) or sum(f.num_rows for f in frames) > NEAR_ROWS:
            return None
        out = {}
        for (kind, i), own in waiting.items():
            table = distinct(pa.concat_tables(own))
            out[kind, i] = Delta(self.spark, self.ticket_schema(i) if kind == "ticket" else self.found_schema(i), table.num_rows, table=table)
        return out

    def _many(self, asks: dict, replies: dict) -> dict:
        """The same on the executors: distinct and anti-joins."""
        cfg, tree = self.config, self.tree
        wanted: dict[tuple, DataFrame] = {}
        for n, frames in asks.items():
            s = self.shape[n]
            wanted["ticket", n] = self.new_rows(union(frames), self.tickets.get(n), s.key + [column(v) for v in s.payload])
        for lead, frames in replies.items():
            wanted["found", lead] = self.new_rows(union(frames), self.found.get(lead), self.found_schema(lead).names)
        for lead in {tree[n].lead for n in asks if not tree.covered(tree[n])}:
            key = self.shape[lead].key
            keys = union([wanted["ticket", n].select(*key) for n in asks if tree[n].lead == lead and not tree.covered(tree[n])])
            seen = None if tree[lead].stored and not cfg.memo else self.goals.get(lead)
            wanted["goal", lead] = self.new_rows(keys, seen, key)
        return self.settler.run(self._groups(wanted), 1 if cfg.parallelism == "fused" else cfg.workers)

    def _chosen(self, waiting: set[int]) -> set[int]:
        cfg, tree = self.config, self.tree
        if cfg.granularity == "sequential" and waiting:
            order = [n.id for n in tree.leads()]
            order = order[self.turn :] + order[: self.turn]
            pick = next(a for a in order if a in waiting)
            self.turn = [n.id for n in tree.leads()].index(pick) + 1
            return {pick}
        waiting = waiting - set(self.pending)  # their last query has not ended yet
        stored = {a for a in waiting if tree[a].stored}
        if cfg.max_concurrent and stored:
            room = cfg.max_concurrent - len(self.pending)
            if room <= 0:
                return waiting - stored
            counts = dict.fromkeys(stored, 0)
            if cfg.scheduler != "fifo":
                for n in list(self.asks):
                    if tree[n].lead in stored:
                        counts[tree[n].lead] += union(self.asks[n]).distinct().count()
            picked = set(self.scheduler.pick(counts, tree)[:room])
            return (waiting - stored if cfg.overlap or not picked else set()) | picked
        self.scheduler.high_water = max(self.scheduler.high_water, len(stored))
        return waiting

    def _groups(self, wanted: dict[tuple, DataFrame]) -> list[dict]:
        how, groups = self.config.parallelism, defaultdict(dict)
        for (kind, i), frame in wanted.items():
            lead = self.tree[i].lead
            groups[{"fused": 0, "lead": lead, "inbox": (lead, kind == "found"), "channel": (kind, i)}[how]][kind, i] = frame
        return list(groups.values())

    def _settle_channels(self, asks: dict, replies: dict) -> tuple[dict, dict]:
        """One job for each channel: its messages are made before the inbox is read."""
        jobs = [{(kind, i, k): f} for kind, box in (("a", asks), ("r", replies)) for i, frames in box.items() for k, f in enumerate(frames)]
        done = self.settler.run(jobs, self.config.workers)
        out: tuple[dict, dict] = (defaultdict(list), defaultdict(list))
        for (kind, i, _), d in done.items():
            if d.count:
                out[kind == "r"][i].append(d.frame)
        return dict(out[0]), dict(out[1])

    def _sifted(self, kind: str, i: int, frames: list[pa.Table]) -> pa.Table:
        """What waits in an inbox, each message once and without those that the ledger has."""
        table, held = distinct(pa.concat_tables(frames)), (self.found if kind == "r" else self.tickets).get(i)
        return table.join(held.table(), table.column_names, join_type="left anti") if held is not None and held.count and self._near(held) else table

    def _take(self, asks: dict, replies: dict, k: int) -> tuple[dict, dict]:
        """The first k rows of each inbox (the first to come, while it is here); the rest goes back."""
        out: tuple[dict, dict] = ({}, {})
        wanted = {}
        for kind, box in (("a", asks), ("r", replies)):
            for i, frames in box.items():
                rows = sum(f.num_rows for f in frames) if all(isinstance(f, pa.Table) for f in frames) else None
                if rows is not None and rows > 2 * self.sifted.get((kind, i), LOCAL_ROWS):
                    frames = [self._sifted(kind, i, frames)]
                    rows = frames[0].num_rows
                    self.sifted[kind, i] = max(rows, LOCAL_ROWS)
                if rows is not None and rows <= NEAR_ROWS:
                    first, left, room = [], deque(frames), k
                    while left and room:
                        f = left.popleft()
                        if f.num_rows > room:
                            left.appendleft(f.slice(room))
                        first.append(f.slice(0, room))
                        room -= first[-1].num_rows
                    out[kind == "r"][i] = first
                    if left:
                        (self.replies if kind == "r" else self.asks)[i] += left
                else:
                    wanted[kind, i] = union([as_frame(self.spark, f) for f in frames]).distinct()
        done = self.settler.run([wanted])
        for (kind, i), d in done.items():
            if not d.count:
                continue
            cols = d.frame.columns
            first = d.frame.orderBy(*cols).limit(k)
            out[kind == "r"][i] = [first]
            if d.count > k:
                (self.replies if kind == "r" else self.asks)[i].append(d.frame.join(first, cols, "left_anti"))
        return out

    def _fetch(self, goals: dict[int, Delta]) -> dict:
        """The store's answers to new goals of stored leads: one composed query for each lead, or one for each goal."""
        wanted: dict[tuple, DataFrame] = {}
        start = time.time()
        near = {}
        for lead, d in goals.items():
            if self._near(d) and (table := self._fetched_near(lead, d)) is not None:
                self.access.accesses += 1
                near["found", lead] = table
        goals = {lead: d for lead, d in goals.items() if ("found", lead) not in near}
        shared = self._shared(goals) if self.config.share_scans and self.config.compose else {}
        for lead, d in goals.items():
            s, p = self.shape[lead], self.tree[lead].pattern

            values = self.known_values(s.given, d)

            def answers(rows: DataFrame, small: bool, s=s, p=p, lead=lead, values=values) -> DataFrame:
                frame = rows.select(*[F.col(c).alias(column(v)) for v, c in s.given.items()]) if s.given else rows.select(F.lit(0).alias("k0"))
                got = self.access.extend(frame, set(p.given), p.atoms, small, shared.get(p.pred) if not p.conjunctive else None, values)
                key = [F.col(column(v)).alias(c) for v, c in s.given.items()] or [F.lit(0).alias("k0")]
                return self.shaped(got.select(*key, *[F.col(column(v)).alias(c) for v, c in s.sought.items()]), self.found_schema(lead)).distinct()

            if self.config.compose:
                self.access.accesses += 0 if not p.conjunctive and p.pred in shared else 1
                rows = answers(d.frame, d.count <= BROADCAST_ROWS)
            else:
                self.access.accesses += d.count
                if d.count > 1000:
                    raise Overflow(f"{d.count} separate lookups in one superstep; use compose=True")
                ones = [self.spark.createDataFrame([tuple(r)], self.goal_schema(lead)) for r in d.frame.toLocalIterator()]
                rows = union([answers(one, True) for one in ones])
            if not self.config.memo and lead in self.found:
                # without the memo the store is asked again; what it says is known, so only the forwarding repeats
                self.found[lead] = Held(self.spark, self.found_schema(lead), self.config.local_rows)
            wanted["found", lead] = rows
        if not wanted and not near:
            return {}
        done = near | self.settler.run(self._groups(wanted), 1 if self.config.parallelism == "fused" else self.config.workers)
        self.access_seconds += time.time() - start
        for (_, lead), d in done.items():
            self.metrics.add(self.step, lead, lead, "facts_read", d.count)
        return done

    def _fetched_near(self, lead: int, goals: Delta) -> Delta | None:
        s, p = self.shape[lead], self.tree[lead].pattern
        frame = goals.table.select(list(s.given.values())).rename_columns([column(v) for v in s.given]) if s.given else goals.table
        got = self.near.extend(frame, set(p.given), p.atoms)
        if got is None:
            return None
        schema = self.found_schema(lead)
        table = distinct(self.shaped(got, schema, {c: column(v) for v, c in (s.given | s.sought).items()}))
        return Delta(self.spark, schema, table.num_rows, table=table)

    def _shared(self, goals: dict[int, Delta]) -> dict[str, DataFrame]:
        """For stored predicates that several leads ask: the facts that any of their goals wants, from one pass over the store."""
        asking: dict[str, list[int]] = defaultdict(list)
        for lead, d in goals.items():
            p = self.tree[lead].pattern
            if not p.conjunctive and p.given and d.count <= BROADCAST_ROWS:
                asking[p.pred].append(lead)
        asking = {pred: leads for pred, leads in asking.items() if len(leads) > 1}
        frames = {}
        for pred, leads in asking.items():
            facts = self.access.catalog.facts(pred, self.access.types[pred])
            wanted = facts
            for lead in leads:
                own = {c: f"a{next(i for i, t in enumerate(self.tree[lead].pattern.atoms[0].terms) if t == v)}" for v, c in self.shape[lead].given.items()}
                rows = goals[lead].frame.distinct().select(*[F.col(c).alias(f"g{lead}_{a}") for c, a in own.items()], F.lit(True).alias(f"hit{lead}"))
                on = [F.col(a) == F.col(f"g{lead}_{a}") for a in own.values()]
                wanted = wanted.join(F.broadcast(rows), on, "left")
            hit = F.lit(False)
            for lead in leads:
                hit = hit | F.coalesce(F.col(f"hit{lead}"), F.lit(False))
            frames["facts", pred] = wanted.filter(hit).select(*facts.columns).distinct()
            self.access.accesses += 1
        return {pred: d.frame if d.count else self.access.catalog.facts(pred, self.access.types[pred]).limit(0) for (_, pred), d in self.settler.run([frames]).items()} if frames else {}

    def _commit(self, done: dict, opened: dict[int, Delta]) -> None:
        """Adds the deltas to the ledger and sends on what they allow."""
        tree = self.tree
        leads = {tree[i].lead for _, i in done}
        for lead in leads:
            news, before = done.get(("found", lead)), self.found.get(lead)
            old_found = before if before is not None and before.count else None
            for n in tree.led_by(lead):
                fresh, had = done.get(("ticket", n.id)), self.tickets.get(n.id)
                small_new = news is not None and news.count <= BROADCAST_ROWS
                if fresh is not None and fresh.count and old_found is not None:
                    self.pair(n, fresh, old_found, fresh.count <= BROADCAST_ROWS, before.count <= BROADCAST_ROWS // 10, fresh=fresh)
                if news is not None and news.count:
                    for tickets, count in ((fresh, fresh.count if fresh else 0), (had, had.count if had else 0)):
                        if count:
                            self.pair(n, tickets, news, count <= BROADCAST_ROWS, small_new, news=news)
            for n in tree.led_by(lead):
                fresh = done.get(("ticket", n.id))
                if fresh is not None and (not tree[lead].stored or self.config.keep_stored_tickets):
                    self.held(self.tickets, n.id, self.ticket_schema(n.id)).append(fresh)
            if news is not None:
                self.held(self.found, lead, self.found_schema(lead)).append(news)
            goals = opened.get(lead)
            if goals is not None and goals.count:
                self.held(self.goals, lead, self.goal_schema(lead)).append(goals)
                if not tree[lead].stored:
                    self.open(tree[lead], goals)
        if self.step % self.config.compact_every == 0:
            for book in (self.tickets, self.goals, self.found):
                for h in book.values():
                    h.compact(self.config.compact_every)

    def _added(self, done: dict) -> dict[int, int]:
        out: dict[int, int] = defaultdict(int)
        for (kind, i), d in done.items():
            lead = self.tree[i].lead
            out[lead] += d.count
            self.metrics.add(self.step, lead, i, f"new_{kind}s", d.count)
        self.metrics.add(self.step, -1, -1, "rows_in_flight", sum(out.values()))
        total = sum(h.count for book in (self.tickets, self.goals, self.found) for h in book.values())
        if self.config.max_rows is not None and total > self.config.max_rows:
            raise Overflow(f"the ledger has {total} rows, more than max_rows")
        return out

    def run(self, seeds: DataFrame | None) -> None:
        """Sends seeds (columns g0, ... or k0) to the root and works until all inboxes are empty."""
        if seeds is not None:
            self.asks[0].append(self.shaped(seeds, self.ticket_schema(0)))
        start = time.time()
        if self.near is not None:
            self.near.load()
        while self.waiting() or self.pending:
            if self.step >= self.config.max_supersteps:
                raise Overflow(f"not quiet after {self.step} supersteps")
            added = self.superstep()
            if not any(added.values()) and not any(r[0] == self.step and r[3] == "busy" for r in self.metrics.rows):
                self.step -= 1  # all inboxes turned out empty: the evaluation was quiet before
            if self.config.save_to and self.step % self.config.save_every == 0 and not self.pending:
                self.save(f"{self.config.save_to.rstrip('/')}/step-{self.step:08d}")
            if not any(added.values()) and self.config.granularity in ("set",) and not self.config.max_concurrent:
                # nothing new was made, so nothing was sent
                self.asks.clear()
                self.replies.clear()
            if self.config.stop_at_first and self.found.get(0) is not None and self.found[0].count:
                break
        if self.pool is not None:
            self.pool.shutdown(wait=True, cancel_futures=True)
            self.pool = None
            self.pending.clear()
        self.metrics.add(self.step, -1, -1, "supersteps", self.step)
        self.metrics.add(self.step, -1, -1, "accesses", self.access.accesses)
        self.metrics.add(self.step, -1, -1, "concurrent_accesses", self.scheduler.high_water)
        self.metrics.add(self.step, -1, -1, "seconds", time.time() - start)
        self.metrics.add(self.step, -1, -1, "access_seconds", self.access_seconds)
        self.metrics.add(self.step, -1, -1, "evaluation_seconds", time.time() - start - self.access_seconds)
        self.metrics.add(self.step, -1, -1, "routed_meanwhile", self.routed_meanwhile)
        self.metrics.add(self.step, -1, -1, "jobs", self.settler.jobs)

    # results
    def root_rows(self) -> DataFrame:
        own = self.found.get(0)
        rows = own.frame() if own is not None and own.count else self.spark.createDataFrame([], self.found_schema(0))
        p = self.tree[0].pattern
        return rows.select(*[F.col(c).alias(v.name) for v, c in p.slots().items()])

    def book(self, kind: str, i: int) -> DataFrame:
        """A ledger entry: kind is goals, found or tickets."""
        books = {"goals": (self.goals, self.goal_schema), "found": (self.found, self.found_schema), "tickets": (self.tickets, self.ticket_schema)}
        held, schema = books[kind]
        own = held.get(i)
        return own.frame() if own is not None and own.count else self.spark.createDataFrame([], schema(i))

    # standing queries
    def add_facts(self, pred: str, rows: DataFrame) -> None:
        """New stored facts (columns in argument order) flow through the remembered goals and tickets."""
        if self.config.inline_stored or not self.config.keep_stored_tickets:
            raise ValueError("standing queries need the tickets of stored leads: inline_stored=False, keep_stored_tickets=True")
        extra = FactCatalog(self.spark).add(pred, rows)
        access = FactAccess(extra, self.program.types)
        wanted: dict[tuple, DataFrame] = {}
        for lead in self.tree.leads():
            p = lead.pattern
            if not lead.stored or all(a.pred != pred for a in p.atoms) or lead.id not in self.goals:
                continue
            if p.conjunctive:
                raise ValueError("standing queries need conjunctive=False")
            s, goals = self.shape[lead.id], self.goals[lead.id]
            frame = goals.frame()
            frame = frame.select(*[F.col(c).alias(column(v)) for v, c in s.given.items()]) if s.given else frame.select(F.lit(0).alias("k0"))
            got = access.extend(frame, set(p.given), p.atoms, goals.count <= BROADCAST_ROWS)
            key = [F.col(column(v)).alias(c) for v, c in s.given.items()] or [F.lit(0).alias("k0")]
            made = self.shaped(got.select(*key, *[F.col(column(v)).alias(c) for v, c in s.sought.items()]), self.found_schema(lead.id))
            wanted["found", lead.id] = self.new_rows(made, self.found.get(lead.id), self.found_schema(lead.id).names)
        self.near = None  # its facts would be old
        stored = self.access.catalog.frame(pred)
        self.access.catalog.add(pred, stored.unionByName(rows.toDF(*stored.columns)))
        if wanted:
            self._commit(self.settler.run([wanted]), {})
        self.run(None)

    # resume
    def save(self, path: str) -> None:
        """The ledger and the inboxes as Parquet under path."""
        entries = []
        for kind, book in (("tickets", self.tickets), ("goals", self.goals), ("found", self.found)):
            for i, h in book.items():
                if h.count:
                    h.frame().write.mode("overwrite").parquet(f"{path}/{kind}_{i}")
                    entries.append([kind, i, h.count])
        for kind, box in (("asks", self.asks), ("replies", self.replies)):
            for i, frames in box.items():
                if frames:
                    union([as_frame(self.spark, f) for f in frames]).write.mode("overwrite").parquet(f"{path}/{kind}_{i}")
                    entries.append([kind, i, -1])
        self.spark.createDataFrame([(json.dumps({"step": self.step, "entries": entries}),)], "state string").coalesce(1).write.mode("overwrite").text(f"{path}/manifest")

    def restore(self, path: str) -> None:
        state = json.loads(self.spark.read.text(f"{path}/manifest").first()[0])
        self.step = state["step"]
        books = {"goals": (self.goals, self.goal_schema), "found": (self.found, self.found_schema), "tickets": (self.tickets, self.ticket_schema)}
        for kind, i, count in state["entries"]:
            if kind in books:
                book, schema = books[kind]
                h = self.held(book, i, schema(i))
                h.parts.append(self.spark.read.schema(schema(i)).parquet(f"{path}/{kind}_{i}"))
                h.count += count
            else:
                schema = self.ticket_schema(i) if kind == "asks" else self.found_schema(i)
                (self.asks if kind == "asks" else self.replies)[i].append(self.spark.read.schema(schema).parquet(f"{path}/{kind}_{i}"))
