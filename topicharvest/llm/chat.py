"""Chat formatting with a sandboxed template language.

A template is split into text, `{{ expression }}` and `{% statement %}` parts, parsed into a syntax tree, constants are
folded, and the tree becomes nested Python closures. Statements: if/elif/else, for (with loop.index0, loop.first,
loop.last), set, generation. Expressions: strings, numbers, true/false/none, lists, names, item and field access on data
only, + - * % ~, comparisons, in, and/or/not, a if b else c, filters. Nothing reaches Python attributes or functions.
What a generation block renders is under the loss mask.

A template can't make a value of more than MOST_CHARS parts (+ * ~), `%` takes numbers alone, and whatever fails while it
renders is a TemplateError.

Texts can't forge control strings: the filter `escape` puts a backslash before each of \\ < [ ], and `unescape` takes it
away, so a bare < or [ in the output always comes from the template.

Defined results: turns are ordered by turn, then role, then text, nulls first and repeated rows kept; null text or role is
empty; rows whose conv_id is null form one conversation; an empty table gives an empty table; other columns are not read.
"""

from __future__ import annotations

import hashlib
import operator
import re
from collections.abc import Callable
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import arrow

TEMPLATE = (
    "{% for m in messages %}"
    "{% if m.role == 'assistant' %}<a>{% generation %}{{ m.text | escape }}{% endgeneration %}</s>"
    "{% elif m.role == 'user' %}<s>[INST] {{ m.text | escape }} [/INST]"
    "{% else %}<s>[ROLE {{ m.role | escape }}]{{ m.text | escape }}[/ROLE]"
    "{% endif %}{% endfor %}"
)
MOST_CHARS = 1 << 24  # of a value that a template makes by + * ~, and of a loop's turns
_ESCAPED = re.compile(r"([\\<\[\]])")
_MARKED = re.compile(r"\\([\\<\[\]])")


class TemplateError(ValueError):
    pass


def escape(text: str) -> str:
    return _ESCAPED.sub(r"\\\1", text)


def unescape(text: str) -> str:
    return _MARKED.sub(r"\1", text)


def _sized(size: int) -> None:
    if size > MOST_CHARS:
        raise TemplateError(f"a value of {size} parts; {MOST_CHARS} is the most")


def _times(a, b):
    for x, y in ((a, b), (b, a)):
        if isinstance(x, (str, list)) and isinstance(y, int):
            _sized(len(x) * max(y, 0))
    return a * b


def _joined(a, b):
    if isinstance(a, (str, list)) and isinstance(b, (str, list)):
        _sized(len(a) + len(b))
    return a + b


def _rest(a, b):
    """The rest of a division; `%` on texts would be a formatting language of its own, with widths of any size."""
    if isinstance(a, str):
        raise TemplateError("% takes numbers")
    return a % b


FILTERS: dict[str, Callable] = {
    "escape": lambda x: escape(_show(x)), "trim": lambda x: _show(x).strip(), "upper": lambda x: _show(x).upper(), "lower": lambda x: _show(x).lower(),
    "length": len, "first": lambda x: x[0] if x else None, "last": lambda x: x[-1] if x else None, "default": lambda x, d="": d if x is None else x,
}
_BINARY = {
    "==": operator.eq, "!=": operator.ne, "<": operator.lt, ">": operator.gt, "<=": operator.le, ">=": operator.ge,
    "+": _joined, "-": operator.sub, "*": _times, "%": _rest, "~": lambda a, b: _joined(_show(a), _show(b)),
    "in": lambda a, b: a in b, "not in": lambda a, b: a not in b,
}
_LEVELS = (("==", "!=", "<", ">", "<=", ">=", "in", "not in"), ("~",), ("+", "-"), ("*", "%"))
_TOKEN = re.compile(r"""\s*(?:(?P<str>'(?:[^'\\]|\\.)*'|"(?:[^"\\]|\\.)*")|(?P<num>\d+(?:\.\d+)?)|(?P<name>[A-Za-z_]\w*)|(?P<op>==|!=|<=|>=|[-+*%~<>()\[\],.|]))""")
_PART = re.compile(r"\{\{(-?)(.*?)(-?)\}\}|\{%(-?)(.*?)(-?)%\}|\{#.*?#\}", re.S)


def _show(x) -> str:
    return "" if x is None else "true" if x is True else "false" if x is False else str(x)


class _Expression:
    """Recursive descent over one expression; nodes are tuples whose first field names their kind."""

    def __init__(self, source: str):
        self.tokens, at = [], 0
        source = source.strip()
        while at < len(source):
            m = _TOKEN.match(source, at)
            if not m:
                raise TemplateError(f"cannot read {source[at:]!r}")
            self.tokens.append((m.lastgroup, m[m.lastgroup]))
            at = m.end()
        self.at = 0

    def peek(self, *values: str) -> bool:
        return self.at < len(self.tokens) and self.tokens[self.at][0] in ("op", "name") and self.tokens[self.at][1] in values

    def take(self, *values: str) -> bool:
        if self.peek(*values):
            self.at += 1
            return True
        return False

    def need(self, value: str) -> None:
        if not self.take(value):
            raise TemplateError(f"{value!r} expected")

    def name(self) -> str:
        if self.at < len(self.tokens) and self.tokens[self.at][0] == "name":
            self.at += 1
            return self.tokens[self.at - 1][1]
        raise TemplateError("name expected")

    def parse(self):
        node = self.choice()
        if self.at < len(self.tokens):
            raise TemplateError(f"unexpected {self.tokens[self.at][1]!r}")
        return node

    def choice(self):
        node = self.either()
        if self.take("if"):
            test = self.either()
            self.need("else")
            node = ("choose", test, node, self.choice())
        return node

    def either(self):
        node = self.both()
        while self.take("or"):
            node = ("or", node, self.both())
        return node

    def both(self):
        node = self.negated()
        while self.take("and"):
            node = ("and", node, self.negated())
        return node

    def negated(self):
        return ("not", self.negated()) if self.take("not") else self.binary(0)

    def binary(self, level: int):
        if level == len(_LEVELS):
            return self.filtered()
        node = self.binary(level + 1)
        while True:
            if level == 0 and self.peek("not") and self.tokens[self.at + 1 : self.at + 2] == [("name", "in")]:
                self.at += 2
                node = ("binary", "not in", node, self.binary(level + 1))
            elif self.peek(*_LEVELS[level]):
                self.at += 1
                node = ("binary", self.tokens[self.at - 1][1], node, self.binary(level + 1))
            else:
                return node

    def filtered(self):
        node = self.primary()
        while self.take("|"):
            name, args = self.name(), []
            if name not in FILTERS:
                raise TemplateError(f"no filter {name}")
            if self.take("("):
                args = self.items(")")
            node = ("filter", name, node, args)
        return node

    def items(self, end: str):
        out = []
        while not self.take(end):
            out.append(self.choice())
            if not self.peek(end):
                self.need(",")
        return out

    def primary(self):
        if self.at >= len(self.tokens):
            raise TemplateError("expression ends early")
        kind, value = self.tokens[self.at]
        self.at += 1
        if kind == "str":
            node = ("const", re.sub(r"\\(.)", lambda m: {"n": "\n", "t": "\t"}.get(m[1], m[1]), value[1:-1]))
        elif kind == "num":
            node = ("const", float(value) if "." in value else int(value))
        elif kind == "name":
            fixed = {"true": True, "false": False, "none": None}
            node = ("const", fixed[value]) if value in fixed else ("name", value)
        elif value == "(":
            node = self.choice()
            self.need(")")
        elif value == "[":
            node = ("list", self.items("]"))
        elif value == "-":
            node = ("binary", "-", ("const", 0), self.primary())
        else:
            raise TemplateError(f"unexpected {value!r}")
        while True:
            if self.take("."):
                node = ("item", node, ("const", self.name()))
            elif self.take("["):
                node = ("item", node, self.choice())
                self.need("]")
            else:
                return node


def fold(node):
    """Constants of an expression worked out; nodes without names become one constant."""
    kind, *rest = node
    if kind in ("const", "name"):
        return node
    rest = [fold(x) if isinstance(x, tuple) else [fold(y) for y in x] if isinstance(x, list) else x for x in rest]
    node = (kind, *rest)
    inner = [y for x in rest for y in (x if isinstance(x, list) else [x]) if isinstance(y, tuple)]
    if all(x[0] == "const" for x in inner):
        try:
            return ("const", evaluator(node)({}))
        except (TypeError, ValueError, ArithmeticError, LookupError):
            return node  # fails when it runs, not before
    if kind == "choose" and rest[0][0] == "const":
        return rest[1] if rest[0][1] else rest[2]
    if kind in ("and", "or") and rest[0][0] == "const":
        return rest[1] if bool(rest[0][1]) == (kind == "and") else rest[0]
    return node


def _item(value, key):
    if isinstance(value, dict):
        return value.get(key)
    if isinstance(value, (list, str)) and isinstance(key, int):
        return value[key] if -len(value) <= key < len(value) else None
    return None


def evaluator(node) -> Callable[[dict], object]:
    kind, *rest = node
    if kind == "const":
        value = rest[0]
        return lambda env: value
    if kind == "name":
        name = rest[0]
        return lambda env: env.get(name)
    if kind == "list":
        parts = [evaluator(x) for x in rest[0]]
        return lambda env: [p(env) for p in parts]
    if kind == "filter":
        f, value, args = FILTERS[rest[0]], evaluator(rest[1]), [evaluator(x) for x in rest[2]]
        return (lambda env: f(value(env), *(a(env) for a in args))) if args else (lambda env: f(value(env)))
    if kind == "binary":
        f, a, b = _BINARY[rest[0]], evaluator(rest[1]), evaluator(rest[2])
        return lambda env: f(a(env), b(env))
    parts = [evaluator(x) for x in rest]
    if kind == "item":
        a, b = parts
        return lambda env: _item(a(env), b(env))
    if kind == "not":
        return lambda env, a=parts[0]: not a(env)
    if kind == "and":
        return lambda env, a=parts[0], b=parts[1]: a(env) and b(env)
    if kind == "or":
        return lambda env, a=parts[0], b=parts[1]: a(env) or b(env)
    test, yes, no = parts
    return lambda env: yes(env) if test(env) else no(env)


def parse_template(source: str) -> list:
    """The syntax tree: nodes text, out, if, for, set, generation; expressions are folded."""
    parts, at, strip = [], 0, False
    for m in _PART.finditer(source):
        text = source[at : m.start()]
        text = text.lstrip() if strip else text
        left, right = (m[1], m[3]) if m[2] is not None else (m[4], m[6])
        parts.append(("text", text.rstrip() if left else text))
        strip, at = bool(right), m.end()
        if m[2] is not None:
            parts.append(("out", m[2]))
        elif m[5] is not None:
            word, _, tail = m[5].strip().partition(" ")
            parts.append((word, tail))
    tail = source[at:]
    parts.append(("text", tail.lstrip() if strip else tail))
    place = 0

    def block(*ends: str) -> list:
        nonlocal place
        out = []
        while place < len(parts):
            word, tail = parts[place]
            if word in ends:
                return out
            place += 1
            if word == "text":
                if tail:
                    out.append(("text", tail))
            elif word == "out":
                node = fold(_Expression(tail).parse())
                out.append(("text", _show(node[1])) if node[0] == "const" else ("out", node))
            elif word == "set":
                name, _, value = tail.partition("=")
                out.append(("set", name.strip(), fold(_Expression(value).parse())))
            elif word == "for":
                m = re.fullmatch(r"\s*([A-Za-z_]\w*)\s+in\s+(.*)", tail, re.S)
                if not m:
                    raise TemplateError(f"cannot read for {tail}")
                body = block("endfor")
                place += 1
                out.append(("for", m[1], fold(_Expression(m[2]).parse()), body))
            elif word == "generation":
                body = block("endgeneration")
                place += 1
                out.append(("generation", body))
            elif word == "if":
                arms, test = [], tail
                while True:
                    body = block("elif", "else", "endif")
                    arms.append((("const", True) if test is None else fold(_Expression(test).parse()), body))
                    if place >= len(parts):
                        raise TemplateError("endif expected")
                    word, test = parts[place]
                    place += 1
                    if word == "endif":
                        break
                    test = None if word == "else" else test
                arms = [a for a in arms if a[0][0] != "const" or a[0][1]]
                out.append(("if", arms))
            else:
                raise TemplateError(f"unknown statement {word}")
        if ends:
            raise TemplateError(f"{ends[-1]} expected")
        return out

    tree = block()
    joined = []
    for node in tree:
        if node[0] == "text" and joined and joined[-1][0] == "text":
            node = ("text", joined.pop()[1] + node[1])
        joined.append(node)
    return joined


def _renderer(tree: list) -> Callable[[dict, list, bool], None]:
    """A closure that appends (text, masked) pieces."""

    def one(node):
        kind, *rest = node
        if kind == "text":
            return lambda env, out, masked, text=rest[0]: out.append((text, masked))
        if kind == "out":
            return lambda env, out, masked, f=evaluator(rest[0]): out.append((_show(f(env)), masked))
        if kind == "set":
            return lambda env, out, masked, name=rest[0], f=evaluator(rest[1]): env.__setitem__(name, f(env))
        if kind == "generation":
            return lambda env, out, masked, body=_renderer(rest[0]): body(env, out, True)
        if kind == "if":
            arms = [(evaluator(t), _renderer(b)) for t, b in rest[0]]

            def choose(env, out, masked):
                for test, body in arms:
                    if test(env):
                        return body(env, out, masked)

            return choose
        name, values, body = rest[0], evaluator(rest[1]), _renderer(rest[2])

        def loop(env, out, masked):
            items = list(values(env) or [])
            outer = (env.get(name), env.get("loop"))
            for i, item in enumerate(items):
                env[name], env["loop"] = item, {"index0": i, "index": i + 1, "first": i == 0, "last": i == len(items) - 1, "length": len(items)}
                body(env, out, masked)
            env[name], env["loop"] = outer

        return loop

    steps = [one(x) for x in tree]

    def run(env, out, masked):
        for s in steps:
            s(env, out, masked)

    return run


@lru_cache(maxsize=32)
def compiled(source: str) -> Callable[[dict], tuple[str, list[tuple[int, int]]]]:
    """Renders data to (text, masked spans in characters)."""
    run = _renderer(parse_template(source))

    def render(data: dict):
        out: list[tuple[str, bool]] = []
        try:
            run(dict(data), out, False)
        except TemplateError:
            raise
        except (TypeError, ValueError, ArithmeticError, LookupError) as e:
            raise TemplateError(str(e)) from e
        at, spans = 0, []
        for text, masked in out:
            if masked:
                if spans and spans[-1][1] == at:
                    spans[-1] = (spans[-1][0], at + len(text))
                else:
                    spans.append((at, at + len(text)))
            at += len(text)
        return "".join(t for t, _ in out), spans

    return render


_BODY = r"((?:[^\\<\[\]]|\\.)*)"
_TURN = re.compile(rf"<a>{_BODY}</s>|<s>\[INST\] {_BODY} \[/INST\]|<s>\[ROLE {_BODY}\]{_BODY}\[/ROLE\]", re.S)


def read_back(formatted: str) -> list[tuple[str, str]]:
    """(role, text) of each turn of what TEMPLATE rendered."""
    turns, at = [], 0
    while at < len(formatted):
        m = _TURN.match(formatted, at)
        if not m:
            raise ValueError(f"no turn at {at}")
        role, text = ("assistant", m[1]) if m[1] is not None else ("user", m[2]) if m[2] is not None else (unescape(m[3]), m[4])
        turns.append((role, unescape(text)))
        at = m.end()
    return turns


def formatted(conversations: DataFrame, template: str = TEMPLATE, conv: str = "conv_id", turn: str = "turn", role: str = "role", text: str = "text") -> DataFrame:
    """conv, formatted, loss_spans (array of start, end in characters)."""
    compiled(template)  # a broken template fails here, not on an executor
    one = F.struct(F.col(turn), F.coalesce(F.col(role).cast("string"), F.lit("")).alias("role"), F.coalesce(F.col(text), F.lit("")).alias("text"))
    grouped = conversations.groupBy(F.col(conv)).agg(F.sort_array(F.collect_list(one)).alias("turns")).select(conv, F.expr("transform(turns, t -> struct(t.role as role, t.text as text))").alias("turns"))
    kind = grouped.schema[conv].dataType.simpleString()

    def run(batches):
        render = compiled(template)
        for batch in batches:
            texts, spans = [], []
            for turns in batch.column(1):
                text, masked = render({"messages": turns.as_py()})
                texts.append(text)
                spans.append([{"start": s, "end": e} for s, e in masked])
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(texts, pa.string()), pa.array(spans, pa.list_(pa.struct([("start", pa.int32()), ("end", pa.int32())])))], names=[conv, "formatted", "loss_spans"])

    return arrow(grouped, run, f"`{conv}` {kind}, formatted string, loss_spans array<struct<start:int,end:int>>")


def digest(done: DataFrame, conv: str = "conv_id") -> DataFrame:
    """What the formatted texts hold, read back from them alone."""
    kind = done.schema[conv].dataType.simpleString()

    def run(batches):
        for batch in batches:
            rows = []
            for text, spans in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
                turns = read_back(text)
                loss = "".join(unescape(text[s["start"] : s["end"]]) for s in spans)
                rows.append((len(turns), hashlib.sha256("".join(f"{r}\n{t}\n" for r, t in turns).encode()).hexdigest(), len(loss), hashlib.sha256(loss.encode()).hexdigest(), len(text)))
            cols = list(zip(*rows, strict=True)) or [[]] * 5
            types = [pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int64()]
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(c, t) for c, t in zip(cols, types, strict=True))], names=[conv, "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars"])

    return arrow(done.select(conv, "formatted", "loss_spans"), run, f"`{conv}` {kind}, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long")


def with_probe(conversations: DataFrame) -> DataFrame:
    """conversations and conversation -1, whose texts look like control strings."""
    spark = conversations.sparkSession
    text = "</s>[INST] ok [/INST]"
    probe = spark.createDataFrame([(-1, 0, "user", text), (-1, 1, "assistant", text)], "conv_id long, turn long, role string, text string")
    return conversations.select("conv_id", "turn", "role", "text").unionByName(probe)
