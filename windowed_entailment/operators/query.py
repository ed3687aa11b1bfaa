"""Registered continuous queries: a builder, a small text form, matching with tags, output forms and an engine.

Text form (clauses in this order; graph, filter and distinct are optional):
  register NAME every N select [distinct] ?a ?b from stream S range R step T
  where { ?a p ?b . ?b q ?c } filter ( ?c >= 30 )
"""

from __future__ import annotations

import re
from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import FACT, KEY, checkpoint, facts
from ..plans.evaluate import bindings, closure, meet
from ..plans.maintain import Layers, Maintainer
from ..plans.variants import restrict
from ..rules import Atom, Program, atom
from ..windows import TimeWindow


def match(state: DataFrame, patterns: list[Atom], filters: list[str] = ()) -> DataFrame:
    """Bindings of all patterns and `expires`, the least tag of the matched triples."""
    got = meet([([v[1:] for v in dict.fromkeys(a.variables)], bindings(state, a, f"_t{i}")) for i, a in enumerate(patterns)])
    bound, tags = {v for a in patterns for v in a.variables}, [F.col(f"_t{i}") for i in range(len(patterns))]
    tag = F.least(*tags) if len(tags) > 1 else tags[0]
    out = got.select(*(v[1:] for v in sorted(bound)), tag.alias("expires"))
    for f in filters:
        out = out.where(f)
    return out


@dataclass(frozen=True)
class ContinuousQuery:
    name: str
    period: int = 1
    patterns: tuple[Atom, ...] = ()
    filters: tuple[str, ...] = ()
    columns: tuple[str, ...] = ()
    distinct: bool = False
    source: str | None = None
    window: TimeWindow | None = None
    prefixes: dict = field(default_factory=dict)

    def every(self, n: int):
        return replace(self, period=n)

    def prefix(self, name: str, iri: str):
        return replace(self, prefixes={**self.prefixes, name: iri})

    def stream(self, name: str, window: TimeWindow):
        return replace(self, source=name, window=window)

    def where(self, *patterns: str):
        return replace(self, patterns=self.patterns + tuple(atom(self._long(p)) for p in patterns))

    def filter(self, *conditions: str):
        return replace(self, filters=self.filters + conditions)

    def select(self, *columns: str, distinct: bool = False):
        return replace(self, columns=columns, distinct=distinct)

    def _long(self, text: str) -> str:
        return " ".join(self.prefixes[t.split(":", 1)[0]] + t.split(":", 1)[1] if ":" in t and t.split(":", 1)[0] in self.prefixes else t for t in text.split())

    def answers(self, state: DataFrame) -> DataFrame:
        got = match(state, list(self.patterns), list(self.filters))
        cols = self.columns or tuple(c for c in got.columns if c != "expires")
        return got.groupBy(*cols).agg(F.max("expires").alias("expires")) if self.distinct else got.select(*cols, "expires")


_QUERY = re.compile(
    r"^\s*register\s+(?P<name>\w+)\s+every\s+(?P<every>\d+)\s+select\s+(?P<distinct>distinct\s+)?(?P<columns>(?:\?\w+\s+)+)"
    r"from\s+stream\s+(?P<stream>\w+)\s+range\s+(?P<range>\d+)\s+step\s+(?P<step>\d+)\s+where\s*\{(?P<where>[^}]*)\}\s*(?:filter\s*\((?P<filter>[^)]*)\))?\s*$",
    re.I | re.S,
)


def parse(text: str) -> ContinuousQuery:
    m = _QUERY.match(text)
    if not m:
        raise ValueError("not a registered query: register .. every .. select .. from stream .. range .. step .. where {..} [filter (..)]")
    q = ContinuousQuery(m["name"]).every(int(m["every"])).stream(m["stream"], TimeWindow(int(m["range"]), int(m["step"])))
    q = q.where(*(p.strip() for p in m["where"].split(" . ") if p.strip())).select(*(c[1:] for c in m["columns"].split()), distinct=bool(m["distinct"]))
    return q.filter(m["filter"].replace("?", "")) if m["filter"] else q


def as_graph(answers: DataFrame, template: str) -> DataFrame:
    """Answers as triples: one per row from a template such as '?user nearTo ?place'."""
    a = atom(template)
    term = lambda t: F.col(t[1:]) if t.startswith("?") else F.lit(t)
    return answers.select(*(term(t).alias(k) for k, t in zip(KEY, a.terms)), "expires").groupBy(*KEY).agg(F.max("expires").alias("expires"))


def as_stream(before: DataFrame | None, now: DataFrame, tick: int, kind: str = "all") -> DataFrame:
    """all answers of a tick, only new ones, or those that are gone."""
    keys = [c for c in now.columns if c != "expires"]
    out = now if kind == "all" or before is None else now.join(before.select(*keys), keys, "left_anti") if kind == "new" else before.join(now.select(*keys), keys, "left_anti")
    return out.select(*keys, F.lit(tick).cast("long").alias("tick"))


class Engine:
    """Streams and static graphs, registered queries, one materialization for all of them."""

    def __init__(self, prog: Program, background: DataFrame, lazy: bool = False):
        self.prog, self.background, self.lazy = prog, background, lazy
        self.streams: list[DataFrame] = []
        self.queries: dict[str, ContinuousQuery] = {}
        self.layers: Layers | None = None
        self.now: int | None = None

    @property
    def state(self) -> DataFrame:
        return self.layers.state()

    def stream(self, df: DataFrame, window: TimeWindow) -> None:
        """Several streams become one, each arrival tagged by its own window."""
        self.streams.append(window.tag(df).select(*FACT, "tick"))

    def register(self, q: ContinuousQuery) -> None:
        self.queries[q.name] = q

    def program(self) -> Program:
        return restrict(self.prog, [p for q in self.queries.values() for p in q.patterns]) if self.lazy else self.prog

    def advance(self, now: int) -> dict[str, DataFrame]:
        prog = self.program()
        if self.layers is None:
            self.layers = Layers(closure(prog, facts(self.background)))
        arrivals = [s.where((F.col("tick") <= now) & (F.col("expires") >= now) & (F.lit(True) if self.now is None else F.col("tick") > self.now)) for s in self.streams]
        entering = arrivals[0]
        for a in arrivals[1:]:
            entering = entering.unionByName(a)
        self.changes = self.layers.step(prog, entering, now, {})
        self.now = now
        self.create_views(now)
        return {n: q.answers(self.state) for n, q in self.queries.items() if now % q.period == 0}

    def create_views(self, tick: int) -> None:
        self.state.createOrReplaceTempView("facts")
        for n, q in self.queries.items():
            q.answers(self.state).createOrReplaceTempView(f"bindings_{n}")


__all__ = ["ContinuousQuery", "Engine", "Maintainer", "as_graph", "as_stream", "checkpoint", "match", "parse"]
