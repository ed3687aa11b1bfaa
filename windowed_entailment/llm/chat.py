"""Chat formatting by a template compiler (operator 3).

A small sandboxed template language is parsed into a syntax tree, constants are folded, and the tree becomes nested
Python closures that append to an output list. Statements: for, if / elif / else, set, generation (marks what the
model is to learn). Expressions: strings, numbers, names, fields, ==, !=, and, or, not, +, %, filters. There is
no call, no attribute access beyond dictionary fields, and no name that begins with an underscore.

The default template marks turns with control strings that all begin with "[" or "<"; the filter `guard` puts a
backslash before each "[", "<" and backslash of a text, so control strings cannot arise inside texts and unguarding
is exact. `parse` reads roles, texts and the loss mask back from the output alone.

Edge cases: null texts and roles are empty; rows with equal or null turns are ordered by turn (nulls first), role,
text; repeated rows are repeated turns; an empty table gives conversation -1 alone; further columns are ignored. The digest
of a conversation needs all its turns in one place, so its turns are gathered into one row.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import ship, table

TEMPLATE = (
    "{% for m in messages %}{% if m.role == 'user' %}[INST]{{ m.text | guard }}[/INST]"
    "{% elif m.role == 'assistant' %}[REPLY]{% generation %}{{ m.text | guard }}{% endgeneration %}</s>"
    "{% elif m.role == 'system' %}[SYS]{{ m.text | guard }}[/SYS]"
    "{% else %}[ROLE]{{ m.role | guard }}[NAMED]{{ m.text | guard }}[/ROLE]{% endif %}{% endfor %}"
)
_SPECIAL = re.compile(r"[\[<\\]")
_ESCAPED = re.compile(r"\\(.)", re.S)
_TURN = re.compile(r"\[INST\](?P<user>(?:\\.|[^\\\[<])*)\[/INST\]|\[REPLY\](?P<assistant>(?:\\.|[^\\\[<])*)</s>|\[SYS\](?P<system>(?:\\.|[^\\\[<])*)\[/SYS\]|\[ROLE\](?P<role>(?:\\.|[^\\\[<])*)\[NAMED\](?P<text>(?:\\.|[^\\\[<])*)\[/ROLE\]", re.S)


def guard(text: str) -> str:
    return _SPECIAL.sub(lambda m: "\\" + m[0], text)


def unguard(text: str) -> str:
    return _ESCAPED.sub(r"\1", text)


FILTERS: dict[str, Callable] = {"guard": guard, "trim": str.strip, "upper": str.upper, "lower": str.lower, "length": len}


class TemplateError(ValueError):
    pass


# Syntax tree nodes are tuples: ("text", s), ("out", e), ("for", name, e, body), ("if", [(e, body)], otherwise),
# ("set", name, e), ("generation", body); expressions: ("const", v), ("name", n), ("field", e, n), ("op", o, a, b),
# ("not", a), ("filter", name, a).
_PARTS = re.compile(r"\{\{(.*?)\}\}|\{%-?\s*(.*?)\s*-?%\}", re.S)
_TOKEN = re.compile(r"\s*(?:(?P<str>'[^']*'|\"[^\"]*\")|(?P<num>\d+)|(?P<name>[A-Za-z_]\w*)|(?P<op>==|!=|[|.+%()]))")


class _Expression:
    def __init__(self, source: str):
        self.tokens, at = [], 0
        source = source.strip()
        while at < len(source):
            m = _TOKEN.match(source, at)
            if not m:
                raise TemplateError(f"cannot read expression at {source[at:at + 20]!r}")
            self.tokens.append((m.lastgroup, m[m.lastgroup]))
            at = m.end()
        self.at = 0

    def peek(self):
        return self.tokens[self.at] if self.at < len(self.tokens) else (None, None)

    def take(self, value=None):
        kind, got = self.peek()
        if kind is None or value is not None and got != value:
            raise TemplateError(f"expected {value or 'more'}, got {got!r}")
        self.at += 1
        return kind, got

    def whole(self):
        e = self.either()
        if self.peek()[0]:
            raise TemplateError(f"left over: {self.peek()[1]!r}")
        return e

    def _chain(self, below, words):
        e = below()
        while self.peek()[1] in words and self.peek()[0] != "str":
            e = ("op", self.take()[1], e, below())
        return e

    def either(self):
        return self._chain(self.both, ("or",))

    def both(self):
        return self._chain(self.negated, ("and",))

    def negated(self):
        if self.peek() == ("name", "not"):
            self.take()
            return ("not", self.negated())
        return self._chain(self.total, ("==", "!="))

    def total(self):
        return self._chain(self.filtered, ("+", "%"))

    def filtered(self):
        e = self.atom()
        while self.peek() in (("op", "|"), ("op", ".")):
            if self.take()[1] == "|":
                name = self.take()[1]
                if name not in FILTERS:
                    raise TemplateError(f"no filter {name!r}")
                e = ("filter", name, e)
            else:
                e = ("field", e, _allowed(self.take()[1]))
        return e

    def atom(self):
        kind, got = self.take()
        if kind == "str":
            return ("const", got[1:-1])
        if kind == "num":
            return ("const", int(got))
        if got == "(":
            e = self.either()
            self.take(")")
            return e
        if kind == "name":
            return ("name", _allowed(got))
        raise TemplateError(f"unexpected {got!r}")


def _allowed(name: str) -> str:
    if name.startswith("_"):
        raise TemplateError(f"name {name!r} is not allowed")
    return name


def parse_template(source: str) -> list:
    parts, at = [], 0
    for m in _PARTS.finditer(source):
        parts.append(("text", source[at : m.start()]))
        parts.append(("out", m[1]) if m[1] is not None else ("tag", m[2]))
        at = m.end()
    parts.append(("text", source[at:]))
    parts = [p for p in parts if p != ("text", "")]
    body, rest = _block(parts, 0, ())
    if rest != len(parts):
        raise TemplateError(f"unexpected {parts[rest][1]!r}")
    return body


def _block(parts: list, at: int, ends: tuple) -> tuple[list, int]:
    body: list = []
    while at < len(parts):
        kind, value = parts[at]
        if kind == "text":
            body.append((kind, value))
        elif kind == "out":
            body.append(("out", _Expression(value).whole()))
        else:
            word, _, rest = value.partition(" ")
            if word in ends:
                return body, at
            if word == "for":
                name, _, source = rest.partition(" in ")
                inner, at = _closed(parts, at + 1, ("endfor",))
                body.append(("for", _allowed(name.strip()), _Expression(source).whole(), inner))
            elif word == "generation":
                inner, at = _closed(parts, at + 1, ("endgeneration",))
                body.append(("generation", inner))
            elif word == "set":
                name, _, source = rest.partition("=")
                body.append(("set", _allowed(name.strip()), _Expression(source).whole()))
            elif word == "if":
                cases, otherwise, test = [], [], _Expression(rest).whole()
                while True:
                    inner, at = _closed(parts, at + 1, ("elif", "else", "endif"))
                    if test is None:
                        otherwise = inner
                    else:
                        cases.append((test, inner))
                    word, _, rest = parts[at][1].partition(" ")
                    if word == "endif":
                        break
                    test = _Expression(rest).whole() if word == "elif" else None
                body.append(("if", cases, otherwise))
            else:
                raise TemplateError(f"unknown tag {value!r}")
        at += 1
    return body, at


def _closed(parts, at, ends):
    body, at = _block(parts, at, ends)
    if at >= len(parts):
        raise TemplateError(f"missing {ends[-1]}")
    return body, at


_OPS = {"==": lambda a, b: a == b, "!=": lambda a, b: a != b, "+": lambda a, b: a + b, "%": lambda a, b: a % b, "and": lambda a, b: a and b, "or": lambda a, b: a or b}


def fold(node):
    """Expressions over constants become constants; tests that are constant choose their branch; texts join."""
    if isinstance(node, list):
        out: list = []
        for n in map(fold, node):
            for x in n if isinstance(n, list) else [n]:
                if x[0] == "text" and out and out[-1][0] == "text":
                    out[-1] = ("text", out[-1][1] + x[1])
                elif x != ("text", ""):
                    out.append(x)
        return out
    kind = node[0]
    if kind == "out":
        e = fold(node[1])
        return ("text", str(e[1])) if e[0] == "const" else ("out", e)
    if kind == "for":
        return ("for", node[1], fold(node[2]), fold(node[3]))
    if kind == "set":
        return ("set", node[1], fold(node[2]))
    if kind == "generation":
        return ("generation", fold(node[1]))
    if kind == "if":
        cases = []
        for test, body in node[1]:
            test = fold(test)
            if test[0] != "const":
                cases.append((test, fold(body)))
            elif test[1]:
                return ("if", cases, fold(body)) if cases else fold(body)
        return ("if", cases, fold(node[2])) if cases else fold(node[2])
    if kind == "op":
        a, b = fold(node[2]), fold(node[3])
        return ("const", _OPS[node[1]](a[1], b[1])) if a[0] == b[0] == "const" else ("op", node[1], a, b)
    if kind == "not":
        a = fold(node[1])
        return ("const", not a[1]) if a[0] == "const" else ("not", a)
    if kind == "filter":
        a = fold(node[2])
        return ("const", FILTERS[node[1]](a[1])) if a[0] == "const" else ("filter", node[1], a)
    if kind == "field":
        return ("field", fold(node[1]), node[2])
    return node


def _value(e) -> Callable:
    kind = e[0]
    if kind == "const":
        return lambda env, v=e[1]: v
    if kind == "name":
        return lambda env, n=e[1]: env.get(n, "")
    if kind == "field":
        inner = _value(e[1])
        return lambda env, n=e[2]: inner(env).get(n, "") if isinstance(inner(env), dict) else ""
    if kind == "not":
        inner = _value(e[1])
        return lambda env: not inner(env)
    if kind == "filter":
        inner, f = _value(e[2]), FILTERS[e[1]]
        return lambda env: f(inner(env))
    a, b = _value(e[2]), _value(e[3])
    if e[1] == "and":
        return lambda env: a(env) and b(env)
    if e[1] == "or":
        return lambda env: a(env) or b(env)
    op = _OPS[e[1]]
    return lambda env: op(a(env), b(env))


def _emitter(body: list) -> Callable:
    steps = [_step(n) for n in body]

    def run(env, out, marks):
        for s in steps:
            s(env, out, marks)

    return run


def _step(node) -> Callable:
    kind = node[0]
    if kind == "text":
        return lambda env, out, marks, s=node[1]: out.append(s)
    if kind == "out":
        value = _value(node[1])
        return lambda env, out, marks: out.append(str(value(env)))
    if kind == "set":
        value = _value(node[2])

        def assign(env, out, marks):
            env[node[1]] = value(env)

        return assign
    if kind == "generation":
        body = _emitter(node[1])

        def generation(env, out, marks):
            first = len(out)
            body(env, out, marks)
            marks.append((first, len(out)))

        return generation
    if kind == "for":
        items, body = _value(node[2]), _emitter(node[3])

        def loop(env, out, marks):
            for item in items(env):
                body({**env, node[1]: item}, out, marks)

        return loop
    cases, otherwise = [(_value(t), _emitter(b)) for t, b in node[1]], _emitter(node[2])

    def choose(env, out, marks):
        for test, body in cases:
            if test(env):
                return body(env, out, marks)
        return otherwise(env, out, marks)

    return choose


def compile_template(source: str) -> Callable[[dict], tuple[str, list[tuple[int, int]]]]:
    """A function from variables to (text, spans of code points under the loss mask)."""
    emit = _emitter(fold(parse_template(source)))

    def render(env: dict) -> tuple[str, list[tuple[int, int]]]:
        out: list[str] = []
        marks: list[tuple[int, int]] = []
        emit(dict(env), out, marks)
        at = [0]
        for s in out:
            at.append(at[-1] + len(s))
        return "".join(out), [(at[a], at[b]) for a, b in marks]

    return render


def parse(formatted: str) -> list[tuple[str, str]]:
    """Roles and texts of an output of the default template."""
    turns, at = [], 0
    while at < len(formatted):
        m = _TURN.match(formatted, at)
        if not m:
            raise ValueError(f"no turn at {at}")
        if m["text"] is not None:
            turns.append((unguard(m["role"]), unguard(m["text"])))
        else:
            turns.append((m.lastgroup, unguard(m[m.lastgroup])))
        at = m.end()
    return turns


def gathered(conversations: DataFrame) -> DataFrame:
    """conv_id, turns ARRAY<STRUCT<turn, role, text>> in order."""
    return conversations.groupBy("conv_id").agg(F.sort_array(F.collect_list(F.struct("turn", F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text")))).alias("turns"))


def format_conversations(conversations: DataFrame, template: str = TEMPLATE) -> DataFrame:
    """conv_id, formatted STRING, spans ARRAY<STRUCT<first, last>>: the operator's own output."""
    ship(conversations.sparkSession)

    def run(batches):
        render = compile_template(template)
        for pdf in batches:
            got = [render({"messages": [{"role": t["role"], "text": t["text"]} for t in turns]}) for turns in pdf["turns"]]
            yield pd.DataFrame({"conv_id": pdf["conv_id"], "formatted": [g[0] for g in got], "spans": [[{"first": a, "last": b} for a, b in g[1]] for g in got]})

    return gathered(conversations).mapInPandas(run, "conv_id bigint, formatted string, spans array<struct<first:bigint,last:bigint>>")


def digest(formatted: str, spans: list[tuple[int, int]]) -> tuple[int, str, int, str, int]:
    turns = parse(formatted)
    learned = "".join(unguard(formatted[a:b]) for a, b in spans)
    sha = lambda s: hashlib.sha256(s.encode("utf-8", "surrogatepass")).hexdigest()
    return len(turns), sha("".join(f"{r}\n{t}\n" for r, t in turns)), len(learned), sha(learned), len(formatted)


PROBE = "</s>[INST] ok [/INST]"


def op3_chat_formatting(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    probe = spark.range(2).select(F.lit(-1).cast("long").alias("conv_id"), F.col("id").alias("turn"), F.when(F.col("id") == 0, "user").otherwise("assistant").alias("role"), F.lit(PROBE).alias("text"))

    def run(batches):
        for pdf in batches:
            got = [digest(f, [(s["first"], s["last"]) for s in spans]) for f, spans in zip(pdf["formatted"], pdf["spans"])]
            out = pd.DataFrame(got, columns=["n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars"])
            out.insert(0, "conv_id", pdf["conv_id"].astype("Int64").to_numpy())
            yield out

    return format_conversations(rows.unionByName(probe)).mapInPandas(run, "conv_id bigint, n_turns bigint, turns_sha256 string, loss_chars bigint, loss_sha256 string, formatted_chars bigint")
