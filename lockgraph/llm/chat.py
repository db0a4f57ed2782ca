"""Chat formatting by a template compiler.

A template is parsed into a syntax tree, constants are folded, and the tree is
turned into Python closures that stream a conversation: they take turns one by
one and give pieces of text, each marked as generated (under the loss mask) or
not.  The language is a sandbox: names, attributes of turns, literals,
comparisons, ``and or not``, ``+``, a fixed set of filters, ``if``, ``for`` over
the turns, ``generation``.  Nothing else can be named or called.

    {% for turn in turns %} ... {{ turn.text | escape }} ... {% endfor %}
    {% if turn.role == "assistant" %} ... {% elif c %} ... {% else %} ... {% endif %}
    {% generation %} ... {% endgeneration %}    {# a comment #}

Control strings start with ``<|``.  ``escape`` puts a backslash between the two
characters wherever a text has them (one more where backslashes already stand
there), so no text can end its turn, and ``unescape`` takes it out again.

Defined cases: null roles and texts are empty; a null conv_id is a conversation;
turns are ordered by turn, role, text, nulls first; repeated rows are turns of
their own; a long conversation comes in several parts of bounded size; an empty
table gives no rows; other columns are passed over.
"""

from __future__ import annotations

import re
from collections.abc import Callable, Iterable, Iterator

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: The default template; ``parse`` reads what it writes.
TEMPLATE = (
    "{% for turn in turns %}<|turn|>{{ turn.role | escape }}<|text|>"
    "{% if turn.role == 'assistant' %}{% generation %}{{ turn.text | escape }}{% endgeneration %}"
    "{% else %}{{ turn.text | escape }}{% endif %}<|end|>{{ '\\n' }}{% endfor %}"
)
PART_CHARS = 1 << 20

_ESCAPED, _OPENER = re.compile(r"<(\\+)\|"), re.compile(r"<(\\*)\|")


def escape(text: str) -> str:
    return _OPENER.sub(lambda m: f"<{m[1]}\\|", text)


def unescape(text: str) -> str:
    return _ESCAPED.sub(lambda m: f"<{m[1][1:]}|", text)


class TemplateError(ValueError):
    """The template is not of the language."""


FILTERS: dict[str, Callable] = {
    "escape": escape, "trim": str.strip, "upper": str.upper, "lower": str.lower, "length": len, "string": str,
}
_LEX = re.compile(r"""\s*(?:(?P<str>"(?:\\.|[^"\\])*"|'(?:\\.|[^'\\])*')|(?P<num>\d+)|(?P<name>[A-Za-z][A-Za-z0-9_]*)|(?P<op>==|!=|<=|>=|[|.()<>+]))""")
_PARTS = re.compile(r"\{%-?\s*(.*?)\s*-?%\}|\{\{\s*(.*?)\s*\}\}|\{#.*?#\}", re.S)
_ESCAPES = {"n": "\n", "t": "\t", "r": "\r"}

Node = tuple  # ("text", s) ("out", expr) ("if", [(expr, body)], body) ("for", name, body) ("generation", body)
# expressions: ("const", v) ("name", n) ("get", e, n) ("filter", n, e) ("op", o, a, b) ("not", e)


class _Expression:
    """Recursive descent over the tokens of one expression."""

    def __init__(self, source: str):
        self.tokens, at = [], 0
        while source[at:].strip():
            m = _LEX.match(source, at)
            if not m:
                raise TemplateError(f"cannot read {source[at:]!r}")
            self.tokens.append((m.lastgroup, m[m.lastgroup]))
            at = m.end()
        self.at = 0

    def peek(self) -> tuple[str | None, str | None]:
        return self.tokens[self.at] if self.at < len(self.tokens) else (None, None)

    def take(self, *values: str) -> str | None:
        kind, value = self.peek()
        if value in values and kind != "str":
            self.at += 1
            return value
        return None

    def whole(self) -> Node:
        e = self.either()
        if self.at < len(self.tokens):
            raise TemplateError(f"unexpected {self.peek()[1]!r}")
        return e

    def either(self) -> Node:
        e = self.both()
        while self.take("or"):
            e = ("op", "or", e, self.both())
        return e

    def both(self) -> Node:
        e = self.negation()
        while self.take("and"):
            e = ("op", "and", e, self.negation())
        return e

    def negation(self) -> Node:
        return ("not", self.negation()) if self.take("not") else self.comparison()

    def comparison(self) -> Node:
        e = self.sum()
        while o := self.take("==", "!=", "<=", ">=", "<", ">", "in"):
            e = ("op", o, e, self.sum())
        return e

    def sum(self) -> Node:
        e = self.filtered()
        while self.take("+"):
            e = ("op", "+", e, self.filtered())
        return e

    def filtered(self) -> Node:
        e = self.atom()
        while o := self.take("|", "."):
            kind, name = self.peek()
            if kind != "name":
                raise TemplateError("a name has to follow")
            self.at += 1
            if o == "|" and name not in FILTERS:
                raise TemplateError(f"no such filter: {name}")
            e = ("filter", name, e) if o == "|" else ("get", e, name)
        return e

    def atom(self) -> Node:
        kind, value = self.peek()
        self.at += 1
        if kind == "str":
            return ("const", re.sub(r"\\(.)", lambda m: _ESCAPES.get(m[1], m[1]), value[1:-1], flags=re.S))
        if kind == "num":
            return ("const", int(value))
        if kind == "name":
            return {"true": ("const", True), "false": ("const", False), "none": ("const", None)}.get(value.lower(), ("name", value))
        if value == "(":
            e = self.either()
            if not self.take(")"):
                raise TemplateError("missing )")
            return e
        raise TemplateError(f"unexpected {value!r}")


def parse_template(source: str) -> list[Node]:
    """The syntax tree: a list of nodes."""
    events, at = [], 0
    for m in _PARTS.finditer(source):
        if m.start() > at:
            events.append(("text", source[at : m.start()]))
        at = m.end()
        if m[1] is not None:
            word, _, rest = m[1].partition(" ")
            events.append(("tag", word, rest.strip()))
        elif m[2] is not None:
            events.append(("out", _Expression(m[2]).whole()))
    if at < len(source):
        events.append(("text", source[at:]))
    events.reverse()

    def body(*ends: str) -> tuple[list[Node], str, str]:
        nodes: list[Node] = []
        while events:
            e = events.pop()
            if e[0] != "tag":
                nodes.append(e)
                continue
            word, rest = e[1], e[2]
            if word in ends:
                return nodes, word, rest
            if word == "if":
                arms, otherwise, condition = [], [], _Expression(rest).whole()
                while True:
                    inner, end, rest = body("elif", "else", "endif")
                    arms.append((condition, inner))
                    if end == "elif":
                        condition = _Expression(rest).whole()
                        continue
                    if end == "else":
                        otherwise, _, _ = body("endif")
                    break
                nodes.append(("if", arms, otherwise))
            elif word == "for" and (m := re.fullmatch(r"([A-Za-z]\w*)\s+in\s+turns", rest)):
                nodes.append(("for", m[1], body("endfor")[0]))
            elif word == "generation":
                nodes.append(("generation", body("endgeneration")[0]))
            else:
                raise TemplateError(f"cannot read {{% {word} {rest} %}}")
        if ends:
            raise TemplateError(f"missing {' or '.join(ends)}")
        return nodes, "", ""

    return body()[0]


_OPS: dict[str, Callable] = {
    "==": lambda a, b: a == b, "!=": lambda a, b: a != b, "<": lambda a, b: a < b, ">": lambda a, b: a > b,
    "<=": lambda a, b: a <= b, ">=": lambda a, b: a >= b, "in": lambda a, b: a in b, "+": lambda a, b: a + b,
}


def fold_expression(e: Node) -> Node:
    kind = e[0]
    if kind in ("const", "name"):
        return e
    if kind == "get":
        return ("get", fold_expression(e[1]), e[2])
    if kind == "filter":
        inner = fold_expression(e[2])
        return ("const", FILTERS[e[1]](inner[1])) if inner[0] == "const" else ("filter", e[1], inner)
    if kind == "not":
        inner = fold_expression(e[1])
        return ("const", not inner[1]) if inner[0] == "const" else ("not", inner)
    _, o, a, b = e
    a, b = fold_expression(a), fold_expression(b)
    if o in ("and", "or"):
        if a[0] == "const":
            return b if bool(a[1]) == (o == "and") else a
        return ("op", o, a, b)
    return ("const", _OPS[o](a[1], b[1])) if a[0] == b[0] == "const" else ("op", o, a, b)


def fold(nodes: list[Node]) -> list[Node]:
    """Constant outputs become text, neighbouring texts one, decided branches go."""
    out: list[Node] = []

    def add(node: Node) -> None:
        if node[0] == "text" and out and out[-1][0] == "text":
            out[-1] = ("text", out[-1][1] + node[1])
        elif node != ("text", ""):
            out.append(node)

    for node in nodes:
        if node[0] == "out":
            e = fold_expression(node[1])
            add(("text", "" if e[1] is None else str(e[1])) if e[0] == "const" else ("out", e))
        elif node[0] == "if":
            arms, otherwise = [], node[2]
            for condition, inner in node[1]:
                c = fold_expression(condition)
                if c[0] == "const" and c[1]:
                    otherwise = inner
                    break
                if c[0] != "const":
                    arms.append((c, fold(inner)))
            for n in [("if", arms, fold(otherwise))] if arms else fold(otherwise):
                add(n)
        elif node[0] == "for":
            add(("for", node[1], fold(node[2])))
        elif node[0] == "generation":
            add(("generation", fold(node[1])))
        else:
            add(node)
    return out


def _closure(e: Node) -> Callable[[dict], object]:
    kind = e[0]
    if kind == "const":
        value = e[1]
        return lambda names: value
    if kind == "name":
        name = e[1]
        return lambda names: names.get(name)
    if kind == "get":
        inner, name = _closure(e[1]), e[2]
        return lambda names: (inner(names) or {}).get(name)
    if kind == "filter":
        inner, f, name = _closure(e[2]), FILTERS[e[1]], e[1]
        return lambda names: f("" if (v := inner(names)) is None else v if name == "length" else str(v))
    if kind == "not":
        inner = _closure(e[1])
        return lambda names: not inner(names)
    _, o, a, b = e
    left, right = _closure(a), _closure(b)
    if o == "and":
        return lambda names: left(names) and right(names)
    if o == "or":
        return lambda names: left(names) or right(names)
    f = _OPS[o]
    return lambda names: f(left(names), right(names))


Render = Callable[[dict, bool], Iterator[tuple[str, bool]]]


def _renderer(nodes: list[Node]) -> Render:
    steps: list[Render] = []
    for node in nodes:
        if node[0] == "text":
            steps.append(lambda names, gen, s=node[1]: iter(((s, gen),)))
        elif node[0] == "out":
            steps.append(lambda names, gen, f=_closure(node[1]): iter((("" if (v := f(names)) is None else str(v), gen),)))
        elif node[0] == "generation":
            steps.append(lambda names, gen, inner=_renderer(node[1]): inner(names, True))
        elif node[0] == "if":

            def choose(names, gen, arms=[(_closure(c), _renderer(b)) for c, b in node[1]], otherwise=_renderer(node[2])):
                for condition, inner in arms:
                    if condition(names):
                        return inner(names, gen)
                return otherwise(names, gen)

            steps.append(choose)
        else:

            def loop(names, gen, name=node[1], inner=_renderer(node[2])):
                turns = iter(names["turns"])
                ahead = next(turns, None)
                index = 0
                while ahead is not None:
                    turn, ahead, index = ahead, next(turns, None), index + 1
                    place = {"index": index, "first": index == 1, "last": ahead is None}
                    yield from inner({**names, name: turn, "loop": place}, gen)

            steps.append(loop)

    def run(names: dict, gen: bool) -> Iterator[tuple[str, bool]]:
        for step in steps:
            yield from step(names, gen)

    return run


def compile_template(source: str) -> Callable[[Iterable[dict]], Iterator[tuple[str, bool]]]:
    """A function from turns (dicts of role and text) to pieces (text, generated)."""
    run = _renderer(fold(parse_template(source)))
    return lambda turns: run({"turns": turns}, False)


def format_conversations(conversations: DataFrame, template: str = TEMPLATE) -> DataFrame:
    """conv_id, part, formatted, spans (start, end of generated text in the part).

    The rows of a conversation follow each other in part order within a
    partition; a part is cut between pieces once it has ``PART_CHARS``.
    """
    compile_template(template)  # say early what is wrong
    schema = "conv_id long, part int, formatted string, spans array<struct<start:long,end:long>>"

    def run(batches):
        from itertools import groupby

        import pyarrow as pa

        render = compile_template(template)
        kinds = [pa.int64(), pa.int32(), pa.string(), pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))]
        names = ["conv_id", "part", "formatted", "spans"]

        def rows():
            for batch in batches:
                yield from zip(*(batch.column(i).to_pylist() for i in range(3)), strict=True)

        out, held = [], 0

        def batch():
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out, strict=True), kinds, strict=True)], names)

        for conv, group in groupby(rows(), key=lambda r: r[0]):
            part, pieces, spans, length = 0, [], [], 0
            for piece, generated in render({"role": r[1], "text": r[2]} for r in group):
                if generated and piece:
                    if spans and spans[-1]["end"] == length:
                        spans[-1]["end"] = length + len(piece)
                    else:
                        spans.append({"start": length, "end": length + len(piece)})
                pieces.append(piece)
                length += len(piece)
                if length >= PART_CHARS:
                    out.append((conv, part, "".join(pieces), spans))
                    yield batch()
                    out, held, part, pieces, spans, length = [], 0, part + 1, [], [], 0
            if length or not part:
                out.append((conv, part, "".join(pieces), spans))
                held += length
            if held >= PART_CHARS or len(out) >= 5_000:
                yield batch()
                out, held = [], 0
        if out:
            yield batch()

    n = int(conversations.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    turns = conversations.select(
        F.col("conv_id").cast("long").alias("conv_id"), F.coalesce(F.col("role").cast("string"), F.lit("")).alias("role"),
        F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"), F.col("turn").alias("turn"),
    )
    ordered = turns.repartition(n, "conv_id").sortWithinPartitions("conv_id", "turn", "role", "text")
    return ordered.select("conv_id", "role", "text").mapInArrow(run, schema)


_TURN = re.compile(r"<\|turn\|>(.*?)<\|text\|>(.*?)<\|end\|>\n", re.S)


def read_back(formatted: DataFrame, stored: bool = False) -> DataFrame:
    """From the output of the default template: what was said, and what the mask covers.

    conv_id, n_turns, turns_sha256, loss_chars, loss_sha256, formatted_chars.  Parts
    are read in the order they come, which is right behind ``format_conversations``;
    output that was ``stored`` and read again, in whatever splits, is put in order first.
    """
    if stored:
        n = int(formatted.sparkSession.conf.get("spark.sql.shuffle.partitions"))
        formatted = formatted.repartition(n, "conv_id").sortWithinPartitions("conv_id", "part")
    names = ["conv_id", "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars"]

    def run(batches):
        import hashlib
        from itertools import groupby

        import pyarrow as pa

        def rows():
            for batch in batches:
                yield from zip(*(batch.column(i).to_pylist() for i in (0, 2, 3)), strict=True)

        out = []
        kinds = [pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int64()]
        for conv, parts in groupby(rows(), key=lambda r: r[0]):
            n, said, loss, loss_chars, chars, rest = 0, hashlib.sha256(), hashlib.sha256(), 0, 0, ""
            for _, text, spans in parts:
                chars += len(text)
                for span in spans:
                    own = unescape(text[span["start"] : span["end"]])
                    loss_chars += len(own)
                    loss.update(own.encode())
                rest, at = rest + text, 0
                for m in _TURN.finditer(rest):
                    said.update(f"{unescape(m[1])}\n{unescape(m[2])}\n".encode())
                    n, at = n + 1, m.end()
                rest = rest[at:]
            if rest:
                raise ValueError(f"conversation {conv} does not end with a whole turn")
            out.append((conv, n, said.hexdigest(), loss_chars, loss.hexdigest(), chars))
            if len(out) >= 5_000:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out, strict=True), kinds, strict=True)], names)
                out = []
        if out:
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out, strict=True), kinds, strict=True)], names)

    return formatted.mapInArrow(run, "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long")
