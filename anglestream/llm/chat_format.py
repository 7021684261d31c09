"""Chat formatting of turns whose content has typed parts.

A visitor walks a turn's parts and gives its text with an ordered placeholder for each image, audio or
document part, the attachments referred to, and how many tokens the placeholders expand to. A turn is then
written as ``### role: text</turn>`` and a line end; strings that mean something to the template are escaped
with a backslash, as is the backslash, so that a formatted turn can be read back exactly.
The text of assistant turns is under the loss mask.

A conversation is the concatenation of its formatted turns, in order of (turn, role, text). They stay separate rows, as a conversation may be
of any length; reading back goes through the sorted rows with running digests and holds one turn at a time.

Defined results: null role and null text are empty; null conv_id is a conversation of its own; equal rows are turns each. Content that is
no JSON of a part or of a list of them is plain text; sizes that are no numbers count as 0, and an attachment is at least one token; a
reference that is no string is kept as JSON.
"""

from __future__ import annotations

import hashlib
import json
import math
import re
from collections.abc import Iterator
from dataclasses import dataclass, field

import pyarrow as pa
import pyspark.sql.functions as F
from pyspark.sql import DataFrame, SparkSession

from anglestream.llm.shared import partitions

HEAD, COLON, TAIL, MEDIA = "### ", ": ", "</turn>", "<media "
#: strings that are escaped inside texts; in role names the colon is too
CONTROLS = ("###", TAIL, MEDIA)
_UNESCAPE = re.compile(r"\\(\\|###|</turn>|<media |:)")
_TURN = re.compile(r"### ((?:[^\\:]|\\.)*): (.*)</turn>\n", re.S)
LOSS_ROLE = "assistant"

#: tokens that a part expands to
PATCH, AUDIO_RATE, PAGE_TOKENS = 28, 25, 512
KINDS = ("text", "image", "audio", "document")
#: larger sizes than this are no sizes
MOST = 1e6


def escape(text: str, *more: str) -> str:
    for x in ("\\", *CONTROLS, *more):
        text = text.replace(x, "\\" + x)
    return text


def unescape(text: str) -> str:
    return _UNESCAPE.sub(r"\1", text)


@dataclass
class Flattened:
    text: str = ""
    attachments: list[str] = field(default_factory=list)
    tokens: int = 0


def number(value) -> float:
    """A size that a part states: a finite number of at least 0, also as text; anything else is 0."""
    try:
        found = float(value) if not isinstance(value, bool) else 0.0
    except (TypeError, ValueError, OverflowError):
        return 0.0
    return found if 0 <= found <= MOST else 0.0


class PartVisitor:
    """Flattens content parts, given as dictionaries with a ``type``, in the order in which they stand.

    A list is visited part by part, at any depth. Text, and any scalar that is not a part, is text; a part of another
    type is an unknown attachment; null is nothing."""

    def __init__(self) -> None:
        self.out, self.pieces = Flattened(), []

    def visit(self, content) -> None:
        waiting = [content]
        while waiting:
            part = waiting.pop()
            if isinstance(part, list):
                waiting += reversed(part)
            elif isinstance(part, dict):
                kind = part.get("type")
                (getattr(self, f"visit_{kind}") if kind in KINDS else self.visit_unknown)(part)
            elif part is not None:
                self.visit_text({"text": part})

    def visit_text(self, part) -> None:
        text = part.get("text")
        if text is not None:
            self.pieces.append(escape(text if isinstance(text, str) else json.dumps(text, ensure_ascii=False)))

    def visit_image(self, part) -> None:
        self._media("image", part, math.ceil(number(part.get("width")) / PATCH) * math.ceil(number(part.get("height")) / PATCH))

    def visit_audio(self, part) -> None:
        self._media("audio", part, math.ceil(number(part.get("seconds")) * AUDIO_RATE))

    def visit_document(self, part) -> None:
        self._media("document", part, math.ceil(number(part.get("pages"))) * PAGE_TOKENS)

    def visit_unknown(self, part) -> None:
        self._media("unknown", part, 0)

    def _media(self, kind: str, part, tokens: int) -> None:
        tokens = max(1, tokens)
        self.pieces.append(f"{MEDIA}{kind} {len(self.out.attachments)} {tokens}/>")
        ref = part.get("ref")
        self.out.attachments.append("" if ref is None else ref if isinstance(ref, str) else json.dumps(ref, ensure_ascii=False))
        self.out.tokens += tokens

    def result(self) -> Flattened:
        self.out.text = "".join(self.pieces)
        return self.out


def flatten(content) -> Flattened:
    visitor = PartVisitor()
    visitor.visit(content)
    return visitor.result()


def parts_of(content: str | None, typed: bool):
    """Content of a row: JSON of one part or a list of parts where typed, else plain text. What is no JSON, or JSON of neither, is plain text."""
    if not typed or not content or content.lstrip()[:1] not in ("[", "{"):
        return content
    try:
        return json.loads(content)
    except (ValueError, RecursionError):
        return content


FORMATTED = "conv_id long, turn long, role string, formatted string, loss_start int, loss_end int, attachments array<string>, media_tokens long"


def format_turns(turns: DataFrame, typed: bool = False) -> DataFrame:
    """(conv_id, turn, role, text) -> one formatted row per turn; loss_start, loss_end: code points of it under the loss mask (equal: none)."""
    names = [x.split()[0] for x in FORMATTED.split(", ")]

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            role = [x or "" for x in batch.column("role").to_pylist()]
            out, start, end, refs, tokens = [], [], [], [], []
            for r, content in zip(role, batch.column("text").to_pylist(), strict=True):
                flat = flatten(parts_of(content, typed))
                head = HEAD + escape(r, ":") + COLON
                out.append(head + flat.text + TAIL + "\n")
                start.append(len(head))
                end.append(len(head) + (len(flat.text) if r == LOSS_ROLE else 0))
                refs.append(flat.attachments)
                tokens.append(flat.tokens)
            yield pa.RecordBatch.from_arrays([batch.column("conv_id").cast(pa.int64()), batch.column("turn").cast(pa.int64()), pa.array(role, pa.string()), pa.array(out, pa.string()), pa.array(start, pa.int32()), pa.array(end, pa.int32()), pa.array(refs, pa.list_(pa.string())), pa.array(tokens, pa.int64())], names)

    return turns.select("conv_id", "turn", "role", "text").mapInArrow(rows, FORMATTED)


READ = "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long"


def read_turn(formatted: str) -> tuple[str, str]:
    """(role, text) of a formatted turn; placeholders stay in the text."""
    role, text = _TURN.fullmatch(formatted).groups()
    return unescape(role), unescape(text)


def read_back(formatted: DataFrame) -> DataFrame:
    """A row per conversation, from its formatted turns."""
    names = [x.split()[0] for x in READ.split(", ")]

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, state, done = object(), None, []

        def close():
            if state is not None:
                done.append((now, state[0], state[1].hexdigest(), state[2], state[3].hexdigest(), state[4]))

        def emit():
            columns = [list(x) for x in zip(*done, strict=True)] if done else [[] for _ in names]
            done.clear()
            return pa.RecordBatch.from_arrays([pa.array(c, pa.string() if n.endswith("sha256") else pa.int64()) for n, c in zip(names, columns, strict=True)], names)

        for batch in batches:
            for conv, text, lo, hi in zip(*(batch.column(x).to_pylist() for x in ("conv_id", "formatted", "loss_start", "loss_end")), strict=True):
                if state is None or conv != now:
                    close()
                    now, state = conv, [0, hashlib.sha256(), 0, hashlib.sha256(), 0]
                role, said = read_turn(text)
                masked = unescape(text[lo:hi])
                state[0] += 1
                state[1].update(f"{role}\n{said}\n".encode())
                state[2] += len(masked)
                state[3].update(masked.encode())
                state[4] += len(text)
            yield emit()
        close()
        yield emit()

    n = partitions(formatted.sparkSession)
    return formatted.repartition(n, "conv_id").sortWithinPartitions("conv_id", "turn", "role", "formatted").mapInArrow(rows, READ)


#: conversation that holds the template's own strings, next to those of the table
PROBE = "\\### Assistant: </turn> ok"


def op2(spark: SparkSession, sf_dir: str) -> DataFrame:
    table = spark.read.parquet(f"{sf_dir}/conversations.parquet").select(F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").cast("long").alias("turn"), "role", "text")
    probe = spark.range(2).select(F.lit(-7).cast("long").alias("conv_id"), F.col("id").alias("turn"), F.when(F.col("id") == 0, "user").otherwise("assistant").alias("role"), F.lit(PROBE).alias("text"))
    # a text becomes a list of one typed part, so the whole table goes through the visitor
    part = F.to_json(F.array(F.struct(F.lit("text").alias("type"), F.coalesce("text", F.lit("")).alias("text"))))
    return read_back(format_turns(table.unionByName(probe).withColumn("text", part), typed=True))


OP2_SQL = r"""
WITH turns AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -7, 0, 'user', '\### Assistant: </turn> ok' UNION ALL SELECT -7, 1, 'assistant', '\### Assistant: </turn> ok'),
sized AS (
  SELECT *, length(replace(replace(replace(replace(text, '\', '\\'), '###', '\###'), '</turn>', '\</turn>'), '<media ', '\<media ')) + length(role) + 14 AS chars FROM turns)
SELECT CAST(conv_id AS BIGINT) AS conv_id, CAST(count(*) AS BIGINT) AS n_turns,
       sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256,
       CAST(coalesce(sum(length(text)) FILTER (role = 'assistant'), 0) AS BIGINT) AS loss_chars,
       sha256(coalesce(string_agg(text, '' ORDER BY turn, role, text) FILTER (role = 'assistant'), '')) AS loss_sha256,
       CAST(sum(chars) AS BIGINT) AS formatted_chars
FROM sized GROUP BY conv_id
"""
