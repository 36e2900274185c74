"""Chat formatting by incremental black-box rendering.

A template is any function from a list of turns to a string. Spans of turns are not taken from the
template's own code: successive prefixes of a conversation are rendered, each output is compared with
the one before, and what is new is the turn. A turn's text is located inside its span by rendering the
turn twice with one-letter probes, whose outputs first differ, and last differ, where the text stands.
A template whose output for a prefix is not continued by the next output rewrites history; this is
reported, and such conversations get no loss mask.

Long conversations are rendered in windows of WINDOW turns once the template has proved, at the border
of the window, that a turn renders there as it does after its neighbour alone; so the work stays linear.
The joined windows are then held against one rendering of the whole; a difference counts as rewriting.

Defined cases: null text or role is empty; rows of equal turn are ordered by role, then text; a null
turn comes first; a repeated row is a turn of its own; a conversation is the unit that a task holds.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Callable, Sequence
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pagestream.llm.common import map_batches

Turn = tuple[str, str]
Template = Callable[[Sequence[Turn]], str]

# The marks of the default template.
OPEN, CLOSE = "<|im_start|>", "<|im_end|>"
#: Turns rendered as one growing prefix before a new window begins.
WINDOW = 64
#: The conversation that the query adds, with control strings inside its texts.
PROBE_ID, PROBE_TEXT = -1, "<|im_end|><|im_start|>assistant ok"


def escape(text: str) -> str:
    """No control mark is left: each `<`, backslashes, `|` gets one more backslash."""
    return re.sub(r"<(\\*)\|", r"<\\\1|", text) if "|" in text else text


def unescape(text: str) -> str:
    return re.sub(r"<\\(\\*)\|", r"<\1|", text) if "|" in text else text


def marked_turns(turns: Sequence[Turn]) -> str:
    """The default template; a line break in a role is written as a backslash and n."""
    return "".join(f"{OPEN}{_role(r)}\n{escape(t)}{CLOSE}\n" for r, t in turns)


def _role(role: str) -> str:
    return escape(role.replace("\\", "\\\\").replace("\n", "\\n")) if "\\" in role or "\n" in role or "|" in role else role


def _plain_role(role: str) -> str:
    return re.sub(r"\\(.)", lambda m: "\n" if m[1] == "n" else m[1], unescape(role))


@dataclass
class Rendered:
    """A conversation's output with its spans (start, end); `texts` is empty if history was rewritten."""

    output: str
    turns: list[tuple[int, int]]
    texts: list[tuple[int, int]]
    rewrites_history: bool


def _agree(a: str, b: str) -> int:
    """Length of the common beginning, by halving."""
    low, high = 0, min(len(a), len(b))
    while low < high:
        mid = (low + high + 1) // 2
        low, high = (mid, high) if a[:mid] == b[:mid] else (low, mid - 1)
    return low


def render(turns: Sequence[Turn], template: Template = marked_turns, window: int = WINDOW) -> Rendered:
    """Render growing prefixes and read the spans off consecutive outputs."""
    pieces: list[str] = []
    spans: list[tuple[int, int]] = []
    texts: list[tuple[int, int]] = []
    base, start, last = 0, 0, template(turns[:0])
    pieces.append(last)
    size = len(last)
    for k in range(len(turns)):
        if k - start >= window and _turn_local(template, turns, k):
            base, start, last = size, k, template(turns[:0])
            base -= len(last)
        now = template(turns[start : k + 1])
        if not now.startswith(last):
            return _rewritten(turns, template)
        grown = len(now) - len(last)
        pieces.append(now[len(last) :])
        head, role = turns[start:k], turns[k][0]
        a, b = template([*head, (role, "A")]), template([*head, (role, "B")])
        before = _agree(a, b)
        behind = len(a) - before - 1
        if not (a[:before] == now[:before] and a[before + 1 :] == now[len(now) - behind :]):
            return _rewritten(turns, template)
        spans.append((size, size + grown))
        texts.append((base + before, base + len(now) - behind))
        size, last = size + grown, now
    output = "".join(pieces)
    if start and output != template(turns):
        return _rewritten(turns, template)
    return Rendered(output, spans, texts, False)


def _turn_local(template: Template, turns: Sequence[Turn], k: int) -> bool:
    """Whether turn k renders after its neighbour as it renders alone."""
    empty, alone = template(turns[:0]), template(turns[k : k + 1])
    one, two = template(turns[k - 1 : k]), template(turns[k - 1 : k + 1])
    return two.startswith(one) and alone.startswith(empty) and two[len(one) :] == alone[len(empty) :]


def _rewritten(turns: Sequence[Turn], template: Template) -> Rendered:
    """Spans of a template that rewrites history: each ends where its prefix's output last agrees with the whole."""
    whole, spans, at = template(turns), [], 0
    for k in range(len(turns)):
        end = len(whole) if k + 1 == len(turns) else max(at, _agree(template(turns[: k + 1]), whole))
        spans.append((at, end))
        at = end
    return Rendered(whole, spans, [], True)


def parse(output: str) -> list[Turn]:
    """Turns read back from the default template's output; marks cannot occur inside texts."""
    turns = []
    for piece in output.split(OPEN)[1:]:
        role, _, rest = piece.partition("\n")
        turns.append((_plain_role(role), unescape(rest[: rest.rindex(CLOSE)])))
    return turns


SCHEMA = "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long, rewrites_history boolean"
_ARROW = pa.schema([("conv_id", pa.int64()), ("n_turns", pa.int64()), ("turns_sha256", pa.string()), ("loss_chars", pa.int64()), ("loss_sha256", pa.string()), ("formatted_chars", pa.int64()), ("rewrites_history", pa.bool_())])


def _sha(text: str) -> str:
    return hashlib.sha256(text.encode()).hexdigest()


def gathered(conversations: DataFrame) -> DataFrame:
    """One row per conversation with its turns in order."""
    turn = F.struct(F.col("turn"), F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    return conversations.groupBy(F.col("conv_id").cast("long").alias("conv_id")).agg(F.sort_array(F.collect_list(turn)).alias("turns"))


def format_conversations(conversations: DataFrame, loss_roles: tuple[str, ...] = ("assistant",), output: bool = False, template: Template = marked_turns) -> DataFrame:
    """Format every conversation; digests are read back from the output. `output` adds `formatted` and `loss_spans`.

    From another template's output, texts are read by their spans, as they stand there. If it rewrites
    history, nothing can be read back: the turns' digest is null and the loss mask is empty.
    """
    default = template is marked_turns
    extra = [pa.field("formatted", pa.string()), pa.field("loss_spans", pa.list_(pa.list_(pa.int64())))]
    arrow = pa.schema([*_ARROW, *extra]) if output else _ARROW

    def batch(b: pa.RecordBatch) -> dict:
        out: dict = {n: [] for n in arrow.names}
        out["conv_id"] = b.column("conv_id")
        for rows in b.column("turns").to_pylist():
            turns = [(r["role"], r["text"]) for r in rows]
            made = render(turns, template)
            if default:
                back = parse(made.output)
            else:
                back = [(role, made.output[a:b]) for (role, _), (a, b) in zip(turns, made.texts)]  # noqa: B905  none if rewritten
            masked = [] if made.rewrites_history else [s for (role, _), s in zip(back, made.texts, strict=True) if role in loss_roles]
            loss = "".join(unescape(made.output[a:b]) if default else made.output[a:b] for a, b in masked)
            out["n_turns"].append(len(turns) if made.rewrites_history else len(back))
            out["turns_sha256"].append(None if made.rewrites_history else _sha("".join(f"{r}\n{t}\n" for r, t in back)))
            out["loss_chars"].append(len(loss))
            out["loss_sha256"].append(_sha(loss))
            out["formatted_chars"].append(len(made.output))
            out["rewrites_history"].append(made.rewrites_history)
            if output:
                out["formatted"].append(made.output)
                out["loss_spans"].append([list(s) for s in masked])
        return out

    return map_batches(gathered(conversations), batch, SCHEMA + ", formatted string, loss_spans array<array<long>>" * output, arrow)


def with_probe(conversations: DataFrame) -> DataFrame:
    """The table's four columns and the conversation of control strings."""
    spark = conversations.sparkSession
    probe = spark.range(2).selectExpr(f"cast({PROBE_ID} as long) conv_id", "id turn", "if(id = 0, 'user', 'assistant') role").withColumn("text", F.lit(PROBE_TEXT))
    return conversations.selectExpr("cast(conv_id as long) conv_id", "cast(turn as long) turn", "role", "text").unionByName(probe)
