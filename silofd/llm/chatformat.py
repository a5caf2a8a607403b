"""Chat formatting with incremental black-box rendering.

A template is any object with ``render(turns) -> str``; nothing is known of its inside. ``locate`` renders successive turn
prefixes: as long as each output starts with the one before it, the new tail is the new turn's span. Where the text sits inside
the span is found by rendering the same prefix with a probe in the text's place. A template whose
longer output does not extend the shorter one rewrites history; this is reported, and spans are then
located in the final output alone, by probing each turn in turn.

Semantics. Turns go by (turn, role, text), null turn first; repeated rows are repeated turns. Null role or text is empty.
A null conversation id is a conversation of its own. An empty table gives no rows. Only the four named columns are read.
One conversation is the unit of work; rows of a task stream through it sorted, so memory is bounded by the
longest conversation.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass
from typing import Protocol

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql import types as T

from .common import require

Turn = tuple[str, str]


class Template(Protocol):
    def render(self, turns: list[Turn]) -> str: ...


class MarkedTurns:
    """``<turn ROLE>`` / text / ``</turn>`` lines. Inside roles and texts every backslash and ``<`` (in roles ``>`` and
    line feeds too) gets a backslash, so no text can forge a mark and all can be read back."""

    _turn = re.compile(r"<turn ([^\\>]*(?:\\.[^\\>]*)*)>\n([^\\<]*(?:\\.[^\\<]*)*)\n</turn>\n", re.S)

    @staticmethod
    def escape(text: str) -> str:
        return text.replace("\\", "\\\\").replace("<", "\\<")

    @staticmethod
    def unescape(text: str) -> str:
        return re.sub(r"\\(.)", r"\1", text, flags=re.S) if "\\" in text else text

    def render(self, turns: list[Turn]) -> str:
        return "".join(f"<turn {self.escape(role).replace('>', '\\>').replace('\n', '\\\n')}>\n{self.escape(text)}\n</turn>\n" for role, text in turns)

    def parse(self, output: str) -> list[Turn]:
        """The turns of an output of ``render``; raises ValueError on anything else."""
        turns, at = [], 0
        while at < len(output):
            if not (m := self._turn.match(output, at)):
                raise ValueError(f"no turn at {at}")
            turns.append((self.unescape(m[1]), self.unescape(m[2])))
            at = m.end()
        return turns


@dataclass(frozen=True)
class Located:
    output: str
    spans: list[tuple[int, int, int, int]]  # of each turn: span start and end, its text's start and end; -1 where the text is not in the output
    rewrites_history: bool


_PROBES = ("\x02probe\x03", "\x04other\x05")


def _text_place(template: Template, turns: list[Turn], k: int, output: str) -> tuple[int, int]:
    """Start and end in ``output`` of turn k's text, from two renderings with probes in its place."""
    starts, after = set(), set()
    for probe in _PROBES:
        probed = template.render([*turns[:k], (turns[k][0], probe), *turns[k + 1 :]])
        at = probed.rfind(probe) if k + 1 == len(turns) else probed.find(probe)
        if at < 0:
            return -1, -1
        starts.add(at)
        after.add(len(probed) - at - len(probe))
    if len(starts) > 1 or len(after) > 1:
        return -1, -1
    return starts.pop(), len(output) - after.pop()


def locate(template: Template, turns: list[Turn]) -> Located:
    before, spans, rewrites = template.render([]), [], False
    for k in range(len(turns)):
        prefix = turns[: k + 1]
        output = template.render(prefix)
        if not output.startswith(before):
            rewrites = True
            break
        spans.append((len(before), len(output), *_text_place(template, prefix, k, output)))
        before = output
    if not rewrites:
        return Located(before, spans, False)
    output = template.render(turns)
    places = [_text_place(template, turns, k, output) for k in range(len(turns))]
    return Located(output, [(a, b, a, b) for a, b in places], True)


SCHEMA = "conv_id {type}, formatted string, roles array<string>, spans array<struct<start:long,end:long,text_start:long,text_end:long>>, rewrites_history boolean"


def format_conversations(conversations: DataFrame, template: Template | None = None) -> DataFrame:
    """One row per conversation: the rendered text, its turns' roles and spans, and whether the template rewrote history."""
    require(conversations, "conv_id", "turn", "role", "text")
    template = template or MarkedTurns()
    struct = T._parse_datatype_string(SCHEMA.format(type=conversations.schema["conv_id"].dataType.simpleString()))
    arrow = to_arrow_schema(struct)

    def rendered(groups: Iterator[tuple[object, list[Turn]]]) -> pa.RecordBatch:
        rows = []
        for conv, turns in groups:
            found = locate(template, turns)
            rows.append({"conv_id": conv, "formatted": found.output, "roles": [r for r, _ in turns], "spans": [dict(zip(("start", "end", "text_start", "text_end"), s, strict=True)) for s in found.spans], "rewrites_history": found.rewrites_history})
        return pa.RecordBatch.from_pylist(rows, schema=arrow)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        started, conv, turns = False, None, []
        for batch in batches:
            done = []
            for c, role, text in zip(*(x.to_pylist() for x in batch.columns), strict=True):
                if started and c != conv:
                    done.append((conv, turns))
                    turns = []
                started, conv = True, c
                turns.append((role or "", text or ""))
            yield rendered(done)
        if started:
            yield rendered([(conv, turns)])

    ordered = conversations.select("conv_id", "turn", "role", "text").repartition("conv_id").sortWithinPartitions("conv_id", "turn", "role", "text")
    return ordered.select("conv_id", "role", "text").mapInArrow(run, struct)


def loss_mask(formatted: DataFrame, role: str = "assistant", unlocated: str = "raise") -> DataFrame:
    """Adds ``loss``: the character ranges whose tokens are trained on, the texts of the given role. A text of that role which
    the template left out or changed has no range: that raises, or with ``unlocated='skip'`` is counted in ``n_unlocated``."""
    if unlocated not in ("raise", "skip"):
        raise ValueError("unlocated is raise or skip")
    pairs = F.filter(F.arrays_zip("roles", "spans"), lambda x: x["roles"] == role)
    found = F.filter(pairs, lambda x: x["spans"]["text_start"] >= 0)
    ranges = F.transform(found, lambda x: F.struct(x["spans"]["text_start"].alias("start"), x["spans"]["text_end"].alias("end")))
    missing = F.size(pairs) - F.size(found)
    if unlocated == "skip":
        return formatted.withColumns({"loss": ranges, "n_unlocated": missing})
    told = F.raise_error(F.concat(F.lit("the output of conversation "), F.coalesce(F.col("conv_id").cast("string"), F.lit("null")), F.lit(f" lacks texts of {role}")))
    return formatted.withColumn("loss", F.when(missing == 0, ranges).otherwise(told))
