"""Maintenance programs: what each generator makes of a program, as lines that run.

A line fills one predicate (role) of the maintenance program from others. Its positive literals are joined and the least
tag goes to the head; tests look at other copies of the head's own triple. `run` evaluates lines stratum by stratum; a
recursive stratum is a semi-naive loop in which a triple is followed as long as its tag rises.

Where the printed rows are ambiguous: negation is over the tagged copy; "superseded" compares with every copy in `new`, whichever
side it came from, and is read after the loop, in which only rising tags count; expired means tag < now.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import FACT, KEY, checkpoint, facts
from ..rules import Atom, Program, Rule
from .evaluate import body, counted, latest, raises, union

TRIPLE = Atom("?s", "?p", "?o")


@dataclass(frozen=True)
class Literal:
    """test: `holds` (joined), or of the head's triple: `absent`, `absent copy` (with this tag), `longer` (another copy outlives it)."""

    role: str
    atom: Atom = TRIPLE
    test: str = "holds"

    def __str__(self) -> str:
        return f"{'' if self.test == 'holds' else self.test + ' '}{self.role}({self.atom})"


@dataclass(frozen=True)
class Line:
    target: str
    generator: str
    literals: tuple[Literal, ...]
    head: Atom = TRIPLE
    when: str = ""  # SQL over the head's tag `expires` and {now}

    @property
    def joined(self) -> tuple[Literal, ...]:
        return tuple(x for x in self.literals if x.test == "holds")

    @property
    def copies(self) -> bool:
        """The target takes the other predicate over unchanged."""
        return len(self.literals) == 1 and self.joined == self.literals and self.head == self.literals[0].atom == TRIPLE and not self.when

    def __str__(self) -> str:
        return f"{self.target}({self.head}) <- {' , '.join(map(str, self.literals))}{' , ' + self.when if self.when else ''}"


def _line(target: str, generator: str, *literals: str | tuple[str, str], when: str = "") -> Line:
    return Line(target, generator, tuple(Literal(x) if isinstance(x, str) else Literal(x[0], test=x[1]) for x in literals), when=when)


# Rows per stored predicate.
_REDERIVE = (
    _line("new", "new1", "stored", ("marked", "absent")),
    _line("new", "new2", "survives"),
    _line("new", "new3", "inserted"),
    _line("plus", "plus", "inserted", ("stored", "absent")),
    _line("minus", "minus", "marked", ("inserted", "absent"), ("survives", "absent")),
)
_EXPIRY = (
    _line("new", "new1", "stored", when="expires >= {now}"),
    _line("new", "new2", "inserted"),
    _line("old", "old1", "stored", ("inserted", "longer")),
    _line("old", "old2", "inserted", ("new", "longer")),
    _line("minus", "minus1", "stored", ("inserted", "absent copy"), when="expires < {now}"),
    _line("minus", "minus2", "old"),
    _line("extra", "extra", "new", ("stored", "absent copy")),
    _line("plus", "plus", "extra", ("old", "absent copy")),
)


def _positions(r: Rule, target: str, generator: str, others: str) -> list[Line]:
    return [Line(target, generator, tuple(Literal(target if i == j else others, a) for j, a in enumerate(r.body)), r.head) for i in range(len(r.body))]


def rederive_program(prog: Program, stated: bool = False) -> list[Line]:
    """Five rows for the stored predicate, and 1 + n + n for each rule of n atoms. stated: one row more, by which a marked triple
    comes back that is still stated itself."""
    out = list(_REDERIVE)
    if stated:
        out.append(Line("survives", "stated", (Literal("marked"), Literal("stated"))))
    for r in prog.rules:
        out.append(Line("survives", "red", (Literal("marked", r.head), *(Literal("new", a) for a in r.body)), r.head))
        out += _positions(r, "marked", "del", "stored") + _positions(r, "inserted", "ins", "new")
    return out


def expiry_program(prog: Program) -> list[Line]:
    """Eight rows for the stored predicate, and n for each rule of n atoms."""
    return list(_EXPIRY) + [x for r in prog.rules for x in _positions(r, "inserted", "ins", "new")]


def explain(lines: list[Line]) -> str:
    return "\n".join(f"{x.generator}: {x}" for x in lines)


def strata(lines: list[Line]) -> list[set[str]]:
    """Targets in an order in which each reads only what is finished, mutually recursive ones together; a test inside such
    a group has no meaning and raises."""
    reads = {t: {x.role for y in lines if y.target == t for x in y.literals} for t in dict.fromkeys(x.target for x in lines)}
    reach = {t: set(r) for t, r in reads.items()}
    for _ in reads:
        for t in reach:
            reach[t] |= {z for x in reach[t] for z in reach.get(x, ())}
    groups: list[set[str]] = []
    for t in reads:
        if not any(t in g for g in groups):
            groups.append({t} | {x for x in reads if x in reach[t] and t in reach[x]})
    if bad := [x for g in groups for x in lines if x.target in g and any(y.test != "holds" and y.role in g for y in x.literals)]:
        raise ValueError(f"negation inside recursion: {bad[0]}")
    return sorted(groups, key=lambda g: len(set().union(*(reach[t] for t in g)) & set(reads)))


def _evaluate(line: Line, relations: dict[str, DataFrame], now: int, at: int | None = None, delta: DataFrame | None = None) -> DataFrame:
    """Copies of the head; the literal `at` reads `delta`. Joins begin at a literal over a small predicate."""
    joined = line.joined
    sources = [delta if i == at else relations[x.role] for i, x in enumerate(joined)]
    small = next((i for i, x in enumerate(joined) if x.role not in ("stored", "new", "stated")), at or 0)
    got = body(Rule(line.generator, line.head, tuple(x.atom for x in joined)), sources, small=small)
    if line.when:
        got = got.where(line.when.format(now=now))
    for x in line.literals:
        if x.test == "longer":
            other = latest(relations[x.role]).withColumnRenamed("expires", "_other")
            got = got.join(other, KEY).where("_other > expires").select(*FACT)
        elif x.test != "holds":
            got = got.join(relations[x.role], KEY if x.test == "absent" else FACT, "left_anti")
    return got.select(*FACT)


def run(lines: list[Line], relations: dict[str, DataFrame], now: int = 0) -> dict[str, DataFrame]:
    """All predicates of a maintenance program from the given ones (copies s, p, o, expires); what is given for a target seeds it.
    A predicate of a loop keeps every copy that once raised its triple; joins and tests read them all."""
    known = dict(relations)
    empty = next(iter(relations.values())).select(*FACT).limit(0)
    for name in {x.target for x in lines} | {y.role for x in lines for y in x.literals}:
        known.setdefault(name, empty)
    for group in strata(lines):
        mine = [x for x in lines if x.target in group]
        loops = [x for x in mine if any(y.role in group for y in x.joined) and not x.copies]
        passes = [x for x in mine if x.copies and x.joined[0].role in group]
        delta = {}
        for t in group:
            first = [_evaluate(x, known, now) for x in mine if x.target == t and x not in loops and x not in passes]
            made = union([known[t].select(*FACT), *first]).distinct()
            delta[t] = counted(made)
        for x in passes:
            t, source = x.target, x.joined[0].role
            delta[t] = counted(delta[t][0].unionByName(delta[source][0]).distinct())
        known |= {t: df for t, (df, _) in delta.items()}
        while loops and any(n for _, n in delta.values()):
            found = {t: [] for t in group}
            for x in loops:
                for i, y in enumerate(x.joined):
                    if y.role in group and delta[y.role][1]:
                        found[x.target].append(_evaluate(x, known, now, i, delta[y.role][0]))
            made = {t: counted(latest(union(parts))) for t, parts in found.items() if parts}
            for x in passes:
                t, source = x.target, x.joined[0].role
                if source in made:
                    made[t] = counted(latest(made[t][0].unionByName(made[source][0]))) if t in made else made[source]
            delta = {t: counted(raises(df, known[t], n)) if n else (df, 0) for t, (df, n) in made.items()}
            delta |= {t: (empty, 0) for t in group if t not in delta}
            known |= {t: known[t].unionByName(df) for t, (df, n) in delta.items() if n}
    return known


def expiry_changes(prog: Program, stored: DataFrame, entering: DataFrame, now: int) -> DataFrame:
    """The changes of a slide by the generated program: copies that came (added, renewed) and went (expired, superseded)."""
    stored = checkpoint(latest(stored))
    out = run(expiry_program(prog), {"stored": stored, "inserted": latest(facts(entering).where(F.col("expires") >= now))}, now)
    was = stored.select(*KEY, F.lit(True).alias("_was"))
    came = out["plus"].select(*FACT).distinct().join(was, KEY, "left").select(*FACT, F.when(F.col("_was"), "renewed").otherwise("added").alias("change"))
    went = out["minus"].select(*FACT).distinct().join(stored, FACT, "left_semi").select(*FACT, F.when(F.col("expires") < now, "expired").otherwise("superseded").alias("change"))
    return came.unionByName(went).withColumn("tick", F.lit(now).cast("long"))


def rederive_changes(prog: Program, stored: DataFrame, entering: DataFrame, leaving: DataFrame, stated: DataFrame, now: int) -> DataFrame:
    """The same for the generated program of over-deletion and re-derivation: triples added and removed. Leaving triples that are
    not stored are ignored; stated: what stays stated."""
    plain = lambda df: facts(df.select(*KEY)).distinct()
    stored = checkpoint(plain(stored))
    marked = plain(leaving).join(stored.select(*KEY), KEY, "left_semi")
    out = run(rederive_program(prog, stated=True), {"stored": stored, "marked": marked, "inserted": plain(entering), "stated": plain(stated)}, now)
    kinds = [out[x].select(*KEY, F.lit(kind).alias("change"), F.lit(now).cast("long").alias("tick")).distinct() for x, kind in (("plus", "added"), ("minus", "removed"))]
    return kinds[0].unionByName(kinds[1])


class Tags:
    """The four tag operations on a table of copies (s, p, o, expires). Each is a join by triple; the table is not changed in place."""

    def __init__(self, copies: DataFrame):
        self.copies = copies.select(*FACT)

    def tag_of(self, triples: DataFrame) -> DataFrame:
        """Every tag of the given triples."""
        return self.copies.join(triples.select(*KEY).distinct(), KEY, "left_semi")

    def other_tags(self, copies: DataFrame) -> DataFrame:
        """The tags of the same triples that differ from the given ones, as `other`."""
        return copies.select(*FACT).join(self.copies.withColumnRenamed("expires", "other"), KEY).where("other != expires")

    def put(self, copies: DataFrame) -> Tags:
        """With the given tags in place of any that their triples had."""
        new = latest(copies.select(*FACT))
        return Tags(self.copies.join(new.select(*KEY), KEY, "left_anti").unionByName(new))

    def forget(self, copies: DataFrame) -> Tags:
        """Without the given copies."""
        return Tags(self.copies.join(copies.select(*FACT).distinct(), FACT, "left_anti"))
