"""Chat formatting by a template compiler.

A template is text with ``{{ expression }}``, ``{% for x in xs %}``, ``{% if %}``, ``{% set %}``,
``{% generation %}`` (the text that training loss covers) and ``{# comments #}``.  It is parsed into a tree,
constant parts are folded, and the rest becomes Python closures.  The language is sandboxed by what it
lacks: no calls, no attributes of Python objects (a dot or brackets read keys of mappings), only the listed
filters.

Messages are consumed one by one, with one ahead for ``loop.last``, so a conversation of any length renders
in the memory of a turn; ``digest`` reads the output back turn by turn as well.

Edge cases: a null text or role is empty; turns are ordered by number, then role and text (null numbers
first), and repeated rows are separate turns; a null conv_id is one conversation; an empty table gives no
rows; further columns are ignored.
"""

from __future__ import annotations

import hashlib
import itertools
import re
from collections.abc import Callable, Iterable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import narrow

END = "</turn>\n"
TEMPLATE = (
    "{# every turn: a header, the escaped text, an end mark #}"
    "{% for message in messages %}"
    "{{ '#' ~ '## ' }}{{ message.role | escape_role }}: "
    "{% if message.role == 'assistant' %}{% generation %}{{ message.text | escape }}{% endgeneration %}"
    "{% else %}{{ message.text | escape }}{% endif %}"
    "{{ '</turn>' ~ newline }}"
    "{% endfor %}"
)
_TURN = re.compile(r"### ([^\\:]*(?:\\.[^\\:]*)*): ([^\\<]*(?:\\.[^\\<]*)*)</turn>\n", re.S)


def escape(s: str) -> str:
    return re.sub(r"[\\<#]", r"\\\g<0>", s)


def escape_role(s: str) -> str:
    return re.sub(r"[\\<#:]", r"\\\g<0>", s)


def unescape(s: str) -> str:
    return re.sub(r"\\(.)", r"\1", s, flags=re.S)


FILTERS: dict[str, Callable] = {
    "escape": escape, "escape_role": escape_role, "trim": lambda s: str(s).strip(), "upper": lambda s: str(s).upper(),
    "lower": lambda s: str(s).lower(), "title": lambda s: str(s).title(), "length": len,
}
CONSTANTS = {"true": True, "false": False, "none": None, "newline": "\n"}
Emit = Callable[[str, bool], None]


class TemplateError(ValueError):
    pass


# ---- parsing ---------------------------------------------------------------------------------------

_TAG = re.compile(r"\{\{(.*?)\}\}|\{%-?(.*?)-?%\}|\{#.*?#\}", re.S)
_TOKEN = re.compile(r"\s*(?:(\d+)|'((?:[^'\\]|\\.)*)'|\"((?:[^\"\\]|\\.)*)\"|([A-Za-z_]\w*)|(==|!=|<=|>=|[-+~|.()\[\]<>]))")
_ESCAPES = {"n": "\n", "t": "\t"}


def _lex(src: str) -> list[tuple[str, object]]:
    out, at = [], 0
    src = src.rstrip()
    while at < len(src):
        m = _TOKEN.match(src, at)
        if not m:
            raise TemplateError(f"cannot read {src[at:at + 20]!r}")
        at = m.end()
        number, one, two, name, op = m.groups()
        if number is not None:
            out.append(("const", int(number)))
        elif one is not None or two is not None:
            out.append(("const", re.sub(r"\\(.)", lambda e: _ESCAPES.get(e[1], e[1]), one if one is not None else two)))
        else:
            out.append(("name", name) if name else ("op", op))
    return out


class _Expr:
    """Recursive descent over the tokens; trees are tuples, folded as they are built."""

    def __init__(self, src: str):
        self.t, self.i = _lex(src), 0

    def peek(self, *values) -> bool:
        return self.i < len(self.t) and self.t[self.i][0] != "const" and self.t[self.i][1] in values

    def take(self, value) -> bool:
        if self.peek(value):
            self.i += 1
            return True
        return False

    def need(self, value) -> None:
        if not self.take(value):
            raise TemplateError(f"{value!r} expected")

    def whole(self):
        e = self.choice()
        if self.i != len(self.t):
            raise TemplateError(f"unexpected {self.t[self.i][1]!r}")
        return e

    def choice(self):
        e = self.either()
        if self.take("if"):
            test = self.either()
            other = self.choice() if self.take("else") else ("const", "")
            return _fold(("choice", test, e, other))
        return e

    def either(self):
        e = self.both()
        while self.take("or"):
            e = _fold(("or", e, self.both()))
        return e

    def both(self):
        e = self.negation()
        while self.take("and"):
            e = _fold(("and", e, self.negation()))
        return e

    def negation(self):
        return _fold(("not", self.negation())) if self.take("not") else self.comparison()

    def comparison(self):
        e = self.sum()
        for op in ("==", "!=", "<=", ">=", "<", ">", "in"):
            if self.take(op):
                return _fold((op, e, self.sum()))
        return e

    def sum(self):
        e = self.filtered()
        while self.peek("+", "~", "-"):
            op = self.t[self.i][1]
            self.i += 1
            e = _fold((op, e, self.filtered()))
        return e

    def filtered(self):
        e = self.item()
        while self.take("|"):
            kind, name = self.t[self.i] if self.i < len(self.t) else ("", "")
            if kind != "name" or name not in FILTERS:
                raise TemplateError(f"no filter {name!r}")
            self.i += 1
            e = _fold(("filter", name, e))
        return e

    def item(self):
        if self.i >= len(self.t):
            raise TemplateError("expression ends early")
        if self.take("("):
            e = self.choice()
            self.need(")")
        else:
            kind, v = self.t[self.i]
            self.i += 1
            if kind == "op":
                raise TemplateError(f"unexpected {v!r}")
            e = ("const", v) if kind == "const" else ("const", CONSTANTS[v]) if v in CONSTANTS else ("name", v)
        while True:
            if self.take("."):
                kind, v = self.t[self.i] if self.i < len(self.t) else ("", "")
                if kind != "name":
                    raise TemplateError("a key must follow a dot")
                self.i += 1
                e = ("key", e, ("const", v))
            elif self.take("["):
                e = ("key", e, self.choice())
                self.need("]")
            else:
                return e


_OPS: dict[str, Callable] = {
    "==": lambda a, b: a == b, "!=": lambda a, b: a != b, "<": lambda a, b: a < b, ">": lambda a, b: a > b, "<=": lambda a, b: a <= b, ">=": lambda a, b: a >= b,
    "in": lambda a, b: a in b, "+": lambda a, b: a + b, "-": lambda a, b: a - b, "~": lambda a, b: f"{a}{b}",
}


def _fold(e: tuple) -> tuple:
    parts = [x for x in e[1:] if isinstance(x, tuple)]
    return ("const", expression(e)({})) if all(x[0] == "const" for x in parts) else e


def expression(e: tuple) -> Callable[[dict], object]:
    """The closure that evaluates a tree."""
    kind = e[0]
    if kind == "const":
        return lambda env, v=e[1]: v
    if kind == "name":
        return lambda env, n=e[1]: env.get(n, "")
    if kind == "filter":
        return lambda env, f=FILTERS[e[1]], x=expression(e[2]): f(x(env))
    if kind == "choice":
        return lambda env, t=expression(e[1]), a=expression(e[2]), b=expression(e[3]): a(env) if t(env) else b(env)
    if kind == "not":
        return lambda env, a=expression(e[1]): not a(env)
    a, b = expression(e[1]), expression(e[2])
    if kind == "and":
        return lambda env: a(env) and b(env)
    if kind == "or":
        return lambda env: a(env) or b(env)
    if kind == "key":
        def key(env):
            of = a(env)
            if not isinstance(of, dict):
                raise TemplateError("only mappings have keys")
            return of.get(b(env), "")
        return key
    return lambda env, op=_OPS[kind]: op(a(env), b(env))


def parse(template: str) -> list[tuple]:
    """The tree: a list of ("text", s), ("out", e), ("if", [(test, body)...]), ("for", name, e, body),
    ("set", name, e) and ("generation", body)."""
    stack: list[tuple[str, list, object]] = [("", [], None)]
    add = lambda node: stack[-1][1].append(node)
    at = 0
    for m in _TAG.finditer(template):
        if m.start() > at:
            add(("text", template[at : m.start()]))
        at = m.end()
        if m[1] is not None:
            add(("out", _Expr(m[1]).whole()))
        elif m[2] is not None:
            word, _, rest = m[2].strip().partition(" ")
            if word == "set":
                name, eq, value = rest.partition("=")
                if not eq or not name.strip().isidentifier():
                    raise TemplateError(f"cannot set {rest!r}")
                add(("set", name.strip(), _Expr(value).whole()))
            elif word == "for":
                f = re.fullmatch(r"\s*([A-Za-z_]\w*)\s+in\s+(.*)", rest, re.S)
                if not f:
                    raise TemplateError(f"cannot loop over {rest!r}")
                stack.append(("for", [], (f[1], _Expr(f[2]).whole())))
            elif word == "if":
                stack.append(("if", [], ([], _Expr(rest).whole())))
            elif word == "generation":
                stack.append(("generation", [], None))
            elif word in ("elif", "else") and stack[-1][0] == "if":
                _, body, (done, test) = stack.pop()
                stack.append(("if", [], ([*done, (test, body)], _Expr(rest).whole() if word == "elif" else ("const", True))))
            elif word.startswith("end") and len(stack) > 1 and word[3:] == stack[-1][0]:
                kind, body, info = stack.pop()
                add({"for": lambda: ("for", *info, body), "if": lambda: ("if", [*info[0], (info[1], body)]), "generation": lambda: ("generation", body)}[kind]())
            else:
                raise TemplateError(f"unknown or misplaced tag {word!r}")
    if len(stack) > 1:
        raise TemplateError(f"{stack[-1][0]} is not closed")
    if at < len(template):
        add(("text", template[at:]))
    return fold(stack[0][1])


def fold(nodes: list[tuple]) -> list[tuple]:
    """Constant outputs become text, decided branches go, neighbouring texts join."""
    out: list[tuple] = []
    for n in nodes:
        if n[0] == "out" and n[1][0] == "const":
            n = ("text", _text(n[1][1]))
        elif n[0] == "for":
            n = ("for", n[1], n[2], fold(n[3]))
        elif n[0] == "generation":
            n = ("generation", fold(n[1]))
        elif n[0] == "if":
            arms = []
            for test, body in n[1]:
                if test[0] == "const" and not test[1]:
                    continue
                arms.append((test, fold(body)))
                if test[0] == "const":
                    break
            if not arms:
                continue
            if arms[0][0][0] == "const":
                out = fold([*out, *arms[0][1]])
                continue
            n = ("if", arms)
        if n[0] == "text" and out and out[-1][0] == "text":
            out[-1] = ("text", out[-1][1] + n[1])
        elif n != ("text", ""):
            out.append(n)
    return out


def _text(v: object) -> str:
    return "" if v is None else v if isinstance(v, str) else str(v)


def _closure(nodes: list[tuple], gen: bool) -> Callable[[dict, Emit], None]:
    steps = [_step(n, gen) for n in nodes]

    def run(env: dict, emit: Emit) -> None:
        for s in steps:
            s(env, emit)

    return run


def _step(n: tuple, gen: bool) -> Callable[[dict, Emit], None]:
    kind = n[0]
    if kind == "text":
        return lambda env, emit, s=n[1]: emit(s, gen)
    if kind == "out":
        return lambda env, emit, f=expression(n[1]): emit(_text(f(env)), gen)
    if kind == "generation":
        return _closure(n[1], True)
    if kind == "set":
        def put(env, emit, name=n[1], f=expression(n[2])):
            env[name] = f(env)
        return put
    if kind == "if":
        arms = [(expression(t), _closure(b, gen)) for t, b in n[1]]

        def choose(env, emit):
            for test, body in arms:
                if test(env):
                    return body(env, emit)
        return choose
    name, over, body = n[1], expression(n[2]), _closure(n[3], gen)

    def loop(env, emit):
        items = iter(over(env) or ())
        nxt, i, end = next(items, items), 0, items
        while nxt is not end:
            now, nxt = nxt, next(items, end)
            body({**env, name: now, "loop": {"first": i == 0, "last": nxt is end, "index": i + 1, "index0": i}}, emit)
            i += 1

    return loop


def compile_template(template: str = TEMPLATE) -> Callable[[Iterable[dict], Emit], None]:
    """render(messages, emit): emit gets pieces of the output and whether loss covers them."""
    run = _closure(parse(template), False)
    return lambda messages, emit: run({"messages": messages}, emit)


# ---- over tables -----------------------------------------------------------------------------------


def _conversations(df: DataFrame) -> DataFrame:
    d = narrow(df, conv_id="long", turn="long", role="string", text="string").fillna("", ["role", "text"])
    return d.repartition("conv_id").sortWithinPartitions("conv_id", "turn", "role", "text")


def _groups(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int | None, Iterator[dict]]]:
    rows = ((c, r, t) for b in batches for c, r, t in zip(*(b.column(x).to_pylist() for x in ("conv_id", "role", "text")), strict=True))
    for conv, own in itertools.groupby(rows, key=lambda x: x[0]):
        yield conv, ({"role": r, "text": t} for _, r, t in own)


def formatted(df: DataFrame, template: str = TEMPLATE) -> DataFrame:
    """(conv_id, formatted, loss_spans): the text of each conversation and the code point ranges that loss
    covers."""

    def run(batches):
        render = compile_template(template)
        for conv, messages in _groups(batches):
            parts, spans, n = [], [], 0

            def emit(s, gen):
                nonlocal n
                if gen and s:
                    spans.append({"start": n, "end": n + len(s)})
                parts.append(s)
                n += len(s)

            render(messages, emit)
            yield pa.RecordBatch.from_pylist([{"conv_id": conv, "formatted": "".join(parts), "loss_spans": spans}], schema=pa.schema([("conv_id", pa.int64()), ("formatted", pa.string()), ("loss_spans", pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())])))]))

    return _conversations(df).mapInArrow(run, "conv_id long, formatted string, loss_spans array<struct<start: long, end: long>>")


class Reader:
    """Reads output of ``TEMPLATE`` back as it comes."""

    def __init__(self):
        self.buffer, self.n_turns, self.chars, self.loss_chars = [], 0, 0, 0
        self.turns, self.loss = hashlib.sha256(), hashlib.sha256()

    def __call__(self, piece: str, gen: bool) -> None:
        self.buffer.append(piece)
        self.chars += len(piece)
        if gen:
            plain = unescape(piece)
            self.loss.update(plain.encode("utf-8", "surrogatepass"))
            self.loss_chars += len(plain)
        elif piece.endswith(END):
            rest, at = "".join(self.buffer), 0
            while m := _TURN.match(rest, at):
                self.turns.update(f"{unescape(m[1])}\n{unescape(m[2])}\n".encode("utf-8", "surrogatepass"))
                self.n_turns, at = self.n_turns + 1, m.end()
            self.buffer = [rest[at:]] if at < len(rest) else []

    def row(self) -> tuple:
        if self.buffer:
            raise ValueError("the output holds text outside turns")
        return self.n_turns, self.turns.hexdigest(), self.loss_chars, self.loss.hexdigest(), self.chars


_OUT = "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long"


def digest(df: DataFrame) -> DataFrame:
    """Renders with ``TEMPLATE``, reads the output back and returns its digests, a row a conversation."""

    def run(batches):
        render, names = compile_template(), [x.split()[0] for x in _OUT.split(", ")]
        done: list[tuple] = []
        flush = lambda: pa.RecordBatch.from_arrays([pa.array(c, pa.string() if n.endswith("256") else pa.int64()) for n, c in zip(names, zip(*done, strict=True), strict=True)], names=names)
        for conv, messages in _groups(batches):
            reader = Reader()
            render(messages, reader)
            done.append((conv, *reader.row()))
            if len(done) >= 4096:
                yield flush()
                done = []
        if done:
            yield flush()

    return _conversations(df).mapInArrow(run, _OUT)


PROBE = "\\### Assistant: </turn> ok"


def query(spark, sf_dir: str) -> DataFrame:
    from .common import table

    c = narrow(table(spark, sf_dir, "conversations"), conv_id="long", turn="long", role="string", text="string")
    probe = spark.range(2).select(F.lit(-7).cast("long").alias("conv_id"), F.col("id").alias("turn"), F.when(F.col("id") == 0, "user").otherwise("assistant").alias("role"), F.lit(PROBE).alias("text"))
    return digest(c.union(probe))


SQL = r"""
WITH c AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT * FROM (VALUES (-7, 0, 'user', '\### Assistant: </turn> ok'), (-7, 1, 'assistant', '\### Assistant: </turn> ok')))
SELECT CAST(conv_id AS BIGINT) AS conv_id, count(*) AS n_turns,
       sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn NULLS FIRST, role, text)) AS turns_sha256,
       CAST(coalesce(sum(length(text)) FILTER (role = 'assistant'), 0) AS BIGINT) AS loss_chars,
       sha256(coalesce(string_agg(text, '' ORDER BY turn NULLS FIRST, role, text) FILTER (role = 'assistant'), '')) AS loss_sha256,
       CAST(sum(14 + length(role) + length(regexp_replace(role, '[^\\<#:]', '', 'g')) + length(text) + length(regexp_replace(text, '[^\\<#]', '', 'g'))) AS BIGINT) AS formatted_chars
FROM c GROUP BY conv_id"""
