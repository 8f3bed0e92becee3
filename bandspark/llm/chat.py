"""Chat formatting with spans found by incremental black-box rendering.

A renderer is any function from turns to one string.  Successive prefixes of a conversation are rendered and consecutive
outputs compared: what is new is the turn's span, and a probe text in the turn's place tells where in it the text lies.
An output that doesn't start with the one before shows a template that rewrites history.

Prefixes are whole, whatever the length of the conversation, which takes time in its square and holds its turns.  Only ``Marked``
templates, whose output is by construction a beginning and then one piece per turn that depends on that turn alone, are rendered
turn by turn after ``exact_turns`` turns, in linear time.  Conversations stream through their task in order of turns.

Cases: null text or role is empty, turns with null or equal numbers come in the order of number, role, text; null conv_id is one
conversation; no rows give only conversation -1 in the query.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bandspark.llm.common import table

Turns = list[tuple[str, str]]
Renderer = Callable[[Turns], str]


class RewritesHistory(ValueError):
    """The template changes what it wrote for earlier turns."""


class Marked:
    """Turns between marks; a backslash goes before each backslash and before each control string inside a text."""

    def __init__(self, head: str, tail: str, begin: str = "", system: str | None = None):
        self.head, self.tail, self.begin = head, tail, begin
        before, _, after = head.partition("{role}")
        self.controls = sorted({x.strip() for x in (before, after, tail, begin) if x.strip()}, key=len, reverse=True)

    def escape(self, text: str) -> str:
        text = text.replace("\\", "\\\\")
        for c in self.controls:
            text = text.replace(c, "\\" + c)
        return text

    @staticmethod
    def unescape(text: str) -> str:
        out, k = [], 0
        while (n := text.find("\\", k)) >= 0:
            out += [text[k:n], text[n + 1 : n + 2]]
            k = n + 2
        return "".join(out) + text[k:]

    def __call__(self, turns: Turns) -> str:
        return self.begin + "".join(self.head.replace("{role}", self.escape(r)) + self.escape(t) + self.tail for r, t in turns)


def counting(turns: Turns) -> str:
    """A template that rewrites history: it begins with the number of turns."""
    return f"{len(turns)}\n" + "".join(f"{r}: {t}\n" for r, t in turns)


TEMPLATES: dict[str, Renderer] = {
    "tagged": Marked("<|turn|>{role}<|text|>", "</s>\n", "<s>"),
    "bracketed": Marked("[INST]{role}[/INST] ", "</s>"),
    "counting": counting,
}


def probe_for(out: str) -> str:
    """A text that out does not hold and that cannot begin within what stands before it."""
    return "\ue0f1" + "\ue0f2" * (1 + max((len(x) for x in re.findall("\ue0f2+", out)), default=0))



class Spans:
    """Spans of one conversation, turn by turn."""

    def __init__(self, render: Renderer, exact_turns: int = 64):
        self.render = render
        self.exact = exact_turns if type(render) is Marked else None
        self.turns: Turns = []
        self.n, self.length, self.last = 0, 0, render([])
        self.begin = len(self.last)
        self.length = self.begin

    def _new(self, before: Turns, turn: tuple[str, str], last: str) -> tuple[str, str, int, int]:
        """The whole output, what it adds, and where in that the text lies."""
        out = self.render([*before, turn])
        if not out.startswith(last):
            raise RewritesHistory(f"turn {self.n} changes the output for the turns before it")
        sign = probe_for(out)
        probe = self.render([*before, (turn[0], sign)])
        at = probe.find(sign, len(last)) if probe.startswith(last) else -1
        if at < 0:
            raise RewritesHistory(f"turn {self.n} changes the output for the turns before it")
        end = len(out) - (len(probe) - at - len(sign))
        if out[:at] != probe[:at] or out[end:] != probe[at + len(sign) :]:
            raise RewritesHistory(f"turn {self.n} changes what is around its text")
        return out, out[len(last) :], at - len(last), end - len(last)

    def add(self, role: str, text: str) -> tuple[str, int, int, int]:
        """What the turn adds to the output, where its text starts and ends in that, and where it starts in the output."""
        turn = (role or "", text or "")
        if self.exact is None or self.n < self.exact:
            self.last, part, a, b = self._new(self.turns, turn, self.last)
        else:
            self.turns, self.last = [], ""
            _, part, a, b = self._new([], turn, self.render([]))
        if self.exact is None or self.n < self.exact:
            self.turns.append(turn)
        at, self.n = self.length, self.n + 1
        self.length += len(part)
        return part, a, b, at


SCHEMA = "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long"


class _Digest:
    def __init__(self, conv, template: Marked, role: str):
        self.conv, self.template, self.role, self.spans = conv, template, role, Spans(template)
        self.turns, self.loss, self.loss_chars = hashlib.sha256(), hashlib.sha256(), 0

    def add(self, role, text) -> None:
        part, a, b, _ = self.spans.add(role, text)
        head, _, rest = part[:a].partition(self.template.head.partition("{role}")[0])
        name = self.template.unescape(rest.rpartition(self.template.head.partition("{role}")[2])[0])
        said = self.template.unescape(part[a:b])
        self.turns.update(f"{name}\n{said}\n".encode())
        if name == self.role:
            self.loss.update(said.encode())
            self.loss_chars += len(said)

    def row(self) -> tuple:
        return (self.conv, self.spans.n, self.turns.hexdigest(), self.loss_chars, self.loss.hexdigest(), self.spans.length)


def _in_order(conversations: DataFrame) -> DataFrame:
    turns = conversations.select(F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").cast("long").alias("turn"), F.coalesce(F.col("role").cast("string"), F.lit("")).alias("role"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    return turns.repartition("conv_id").sortWithinPartitions("conv_id", "turn", "role", "text")


def digested(conversations: DataFrame, template: str = "tagged", loss_role: str = "assistant") -> DataFrame:
    """One row per conversation, read back from its formatted output."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        chosen, now, rows = TEMPLATES[template], None, []
        names = [x.split()[0] for x in SCHEMA.split(", ")]
        kinds = (pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int64())
        pack = lambda: pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), kinds, strict=True)], names)
        for b in batches:
            for conv, role, text in zip(b["conv_id"].to_pylist(), b["role"].to_pylist(), b["text"].to_pylist(), strict=True):
                if now is None or now.conv != conv:
                    if now is not None:
                        rows.append(now.row())
                    now = _Digest(conv, chosen, loss_role)
                now.add(role, text)
            if len(rows) > 5000:
                yield pack()
                rows = []
        if now is not None:
            rows.append(now.row())
        if rows:
            yield pack()

    return _in_order(conversations).mapInArrow(run, SCHEMA)


def formatted(conversations: DataFrame, template: str = "tagged") -> DataFrame:
    """(conv_id, turn, role, part, start, text_start, text_end): each turn's piece of the output and its places in the whole."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        chosen, now, spans = TEMPLATES[template], object(), None
        for b in batches:
            parts, at, first, last = [], [], [], []
            for conv, role, text in zip(b["conv_id"].to_pylist(), b["role"].to_pylist(), b["text"].to_pylist(), strict=True):
                fresh = now != conv
                if fresh:
                    now, spans = conv, Spans(chosen)
                part, x, y, start = spans.add(role, text)
                if fresh:
                    part, x, y, start = chosen([]) + part, x + start, y + start, 0
                parts.append(part)
                at.append(start)
                first.append(start + x)
                last.append(start + y)
            yield pa.RecordBatch.from_arrays([b["conv_id"], b["turn"], b["role"], pa.array(parts, pa.string()), *(pa.array(x, pa.int64()) for x in (at, first, last))], ["conv_id", "turn", "role", "part", "start", "text_start", "text_end"])

    return _in_order(conversations).mapInArrow(run, "conv_id long, turn long, role string, part string, start long, text_start long, text_end long")


def op8_chat(spark: SparkSession, sf_dir: str) -> DataFrame:
    turns = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    odd = "</s>[INST] ok [/INST]"
    more = spark.createDataFrame([(-1, 0, "user", odd), (-1, 1, "assistant", odd)], "conv_id long, turn long, role string, text string")
    return digested(turns.unionByName(more))


# formatted_chars follows from the template: its marks, and a backslash for each control string or backslash in a text
_ESC = "replace(replace(replace(replace(replace(coalesce({}, ''), '\\', '\\\\'), '<|turn|>', '\\<|turn|>'), '<|text|>', '\\<|text|>'), '</s>', '\\</s>'), '<s>', '\\<s>')"
QUERIES = {"op8_chat": op8_chat}
ORACLE = {
    "op8_chat": f"""
WITH turns AS (
    SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
    UNION ALL SELECT * FROM (VALUES (-1, 0, 'user', '</s>[INST] ok [/INST]'), (-1, 1, 'assistant', '</s>[INST] ok [/INST]'))
), said AS (
    SELECT conv_id, count(*) AS n_turns, string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn NULLS FIRST, role, text) AS turns,
        coalesce(string_agg(text, '' ORDER BY turn NULLS FIRST, role, text) FILTER (WHERE role = 'assistant'), '') AS loss,
        sum(length({_ESC.format('role')}) + length({_ESC.format('text')}) + 21) AS chars
    FROM turns GROUP BY conv_id
)
SELECT conv_id, n_turns, sha256(turns) AS turns_sha256, length(loss)::BIGINT AS loss_chars, sha256(loss) AS loss_sha256, (3 + chars)::BIGINT AS formatted_chars FROM said"""
}
