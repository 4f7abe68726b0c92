"""Chat formatting of typed content parts.

A turn's content is an ordered list of parts: text, image, audio or document. A visitor flattens them into
one string in which every attachment is a numbered placeholder, and records for each its reference, its
place and how many tokens it expands to. A turn is written as

    <|role|>content<|end|>

and every `<` and `\\` of a role or text is preceded by a `\\`, so what a text says can't be taken for a
mark, and reading back undoes exactly that. The loss mask covers the content of assistant turns.

Turns are formatted one by one, before any exchange, so a conversation that holds a third of all rows costs
no task more than its turns. An unknown type of part is an error that stops the job. Digests over a conversation are taken from its turns as they stream by in
order, with the state of one conversation in memory. Turns of equal number go by role, then text; null
numbers come first; null roles and texts count as empty; rows without conversation id form one conversation
of null id; repeated rows are turns of their own; an empty table gives no rows (the query adds its own
conversation); extra columns are ignored.
"""

from __future__ import annotations

import hashlib
import re
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, functions as F

from seriesmend.llm.common import halves, slices, spread, table

PARTS = "array<struct<type: string, text: string, ref: string, width: int, height: int, seconds: double, pages: int>>"
ATTACHMENTS = pa.list_(pa.struct([("kind", pa.string()), ("ref", pa.string()), ("at", pa.int32()), ("tokens", pa.int64())]))


def escape(text: str) -> str:
    return text.replace("\\", "\\\\").replace("<", "\\<")


def escape_role(role: str) -> str:
    return escape(role).replace("|", "\\|")


def unescape(text: str) -> str:
    return re.sub(r"\\(.)", r"\1", text, flags=re.DOTALL)


@dataclass
class TokenCosts:
    """How many tokens an attachment becomes."""

    patch: int = 28  # pixels of a side of an image patch
    image_default: int = 256  # of unknown size
    audio_per_second: float = 12.5
    document_per_page: int = 512


@dataclass
class Flattener:
    """Visits the parts of one turn in order."""

    costs: TokenCosts = field(default_factory=TokenCosts)
    pieces: list[str] = field(default_factory=list)
    attachments: list[dict] = field(default_factory=list)
    length: int = 0

    def visit(self, part: dict) -> None:
        getattr(self, f"visit_{part.get('type') or 'text'}", self.visit_unknown)(part)

    def _put(self, piece: str) -> None:
        self.pieces.append(piece)
        self.length += len(piece)

    def _attach(self, kind: str, part: dict, tokens: int) -> None:
        self.attachments.append({"kind": kind, "ref": part.get("ref"), "at": self.length, "tokens": tokens})
        self._put(f"<|{kind}:{len(self.attachments) - 1}|>")

    def visit_text(self, part: dict) -> None:
        self._put(escape(part.get("text") or ""))

    def visit_image(self, part: dict) -> None:
        w, h, side = part.get("width"), part.get("height"), self.costs.patch
        self._attach("image", part, -(-w // side) * -(-h // side) if w and h else self.costs.image_default)

    def visit_audio(self, part: dict) -> None:
        self._attach("audio", part, int(-(-(part.get("seconds") or 0) * self.costs.audio_per_second // 1)))

    def visit_document(self, part: dict) -> None:
        self._attach("document", part, (part.get("pages") or 1) * self.costs.document_per_page)

    def visit_unknown(self, part: dict) -> None:
        raise ValueError(f"no such content part: {part.get('type')}")


def text_part(text: Column) -> Column:
    """A text column as a list of one part."""
    return F.array(F.struct(F.lit("text").alias("type"), text.alias("text"))).cast("array<struct<type: string, text: string>>")


def format_turns(turns: DataFrame, costs: TokenCosts | None = None, id_col: str = "conv_id", turn_col: str = "turn", role_col: str = "role", parts: Column | None = None) -> DataFrame:
    """conv_id, turn, role, segment (the formatted turn), loss_start, loss_end (code points of the segment under
    the loss mask, end exclusive), attachments. parts: array of structs with a type; by default column `text`."""
    costs = costs or TokenCosts()
    parts = text_part(F.col("text").cast("string")) if parts is None else parts
    rows = turns.select(F.col(id_col).cast("long").alias("conv_id"), F.col(turn_col).cast("long").alias("turn"), F.coalesce(F.col(role_col).cast("string"), F.lit("")).alias("role"), parts.alias("parts"))

    def run(batches):
        for batch in (part for whole in batches for part in halves(whole, 4 << 20)):
            segments, starts, ends, attached = [], [], [], []
            for role, content in zip(batch["role"].to_pylist(), batch["parts"].to_pylist()):
                flat = Flattener(costs)
                for part in content or []:
                    flat.visit(part or {})
                head = f"<|{escape_role(role)}|>"
                segments.append("".join([head, *flat.pieces, "<|end|>"]))
                starts.append(len(head))
                ends.append(len(head) + (flat.length if role == "assistant" else 0))
                attached.append([a | {"at": a["at"] + len(head)} for a in flat.attachments])
            yield pa.RecordBatch.from_arrays([batch["conv_id"], batch["turn"], batch["role"], pa.array(segments, pa.string()), pa.array(starts, pa.int32()), pa.array(ends, pa.int32()), pa.array(attached, ATTACHMENTS)], ["conv_id", "turn", "role", "segment", "loss_start", "loss_end", "attachments"])

    return rows.mapInArrow(run, "conv_id long, turn long, role string, segment string, loss_start int, loss_end int, attachments array<struct<kind: string, ref: string, at: int, tokens: long>>")


_in_role, _in_text = re.compile(r"\\.|[<|]", re.DOTALL), re.compile(r"\\.|<", re.DOTALL)
_placeholder = re.compile(r"<\|(?:image|audio|document):\d+\|>")


def _until(text: str, at: int, stops: re.Pattern, mark: str) -> int:
    """Where mark stands, past escapes and placeholders; looks at each character once and keeps none."""
    for m in stops.finditer(text, at):
        if m[0][0] == "\\" or _placeholder.match(text, m.start()):
            continue
        if text.startswith(mark, m.start()):
            return m.start()
        break
    raise ValueError(f"no {mark} after {at}")


def parse(formatted: str) -> list[tuple[str, str]]:
    """(role, text) of each turn of a formatted conversation; placeholders stay in the text."""
    found, at = [], 0
    while at < len(formatted):
        if not formatted.startswith("<|", at):
            raise ValueError(f"no turn at {at}")
        bar = _until(formatted, at + 2, _in_role, "|>")
        end = _until(formatted, bar + 2, _in_text, "<|end|>")
        found.append((unescape(formatted[at + 2 : bar]), unescape(formatted[bar + 2 : end])))
        at = end + 7
    return found


def conversations(segments: DataFrame) -> DataFrame:
    """conv_id, formatted, loss_spans: whole conversations, for those that fit a row."""
    ordered = F.sort_array(F.collect_list(F.struct("turn", "role", "segment", "loss_start", "loss_end"))).alias("s")
    rows = segments.groupBy("conv_id").agg(ordered)
    at = F.transform("s", lambda x, i: F.aggregate(F.slice("s", 1, i), F.lit(0), lambda n, y: n + F.length(y["segment"])))
    spans = F.filter(F.zip_with("s", at, lambda x, a: F.struct((a + x["loss_start"]).alias("start"), (a + x["loss_end"]).alias("end"))), lambda x: x["end"] > x["start"])
    return rows.select("conv_id", F.array_join(F.transform("s", lambda x: x["segment"]), "").alias("formatted"), spans.alias("loss_spans"))


def read_back(segments: DataFrame) -> DataFrame:
    """Per conversation what its formatted turns say: turns, digests of them and of the text under the mask."""

    def run(batches):
        now, state, out = (), None, []

        def done():
            conv, turns, whole, chars, loss, formatted = state
            out.append((conv, turns, whole.hexdigest(), chars, loss.hexdigest(), formatted))

        def batch_of():
            types = (pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int64())
            made = pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out) if out else ((),) * 6, types)], ["conv_id", "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars"])
            out.clear()
            return made

        for batch in (part for whole in batches for part in slices(whole, "segment", 4 << 20)):
            for conv, segment, start, end in zip(*(batch[c].to_pylist() for c in ("conv_id", "segment", "loss_start", "loss_end"))):
                if now != (conv,):
                    if state:
                        done()
                    now, state = (conv,), [conv, 0, hashlib.sha256(), 0, hashlib.sha256(), 0]
                for role, text in parse(segment):
                    state[1] += 1
                    state[2].update(f"{role}\n{text}\n".encode())
                masked = unescape(segment[start:end])
                state[3] += len(masked)
                state[4].update(masked.encode())
                state[5] += len(segment)
            yield batch_of()
        if state:
            done()
        yield batch_of()

    dealt = segments.repartition(spread(segments, 32 << 20), "conv_id").sortWithinPartitions("conv_id", "turn", "role", "segment")
    return dealt.select("conv_id", "segment", "loss_start", "loss_end").mapInArrow(run, "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long")


def op7_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    turns = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    probe = "</s>[INST] ok [/INST]"
    own = spark.createDataFrame([(-1, 0, "user", probe), (-1, 1, "assistant", probe)], "conv_id long, turn long, role string, text string")
    return read_back(format_turns(turns.unionByName(own)))


SQL = r"""
WITH turns AS (SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -1, 0, 'user', '</s>[INST] ok [/INST]' UNION ALL SELECT -1, 1, 'assistant', '</s>[INST] ok [/INST]'),
sized AS (SELECT *, 11 + 2 * (length(role) + length(text)) - length(replace(replace(replace(role, '\', ''), '<', ''), '|', '')) - length(replace(replace(text, '\', ''), '<', '')) AS formatted FROM turns)
SELECT CAST(conv_id AS BIGINT) AS conv_id, count(*) AS n_turns,
  sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256,
  CAST(coalesce(sum(length(text)) FILTER (WHERE role = 'assistant'), 0) AS BIGINT) AS loss_chars,
  sha256(coalesce(string_agg(text, '' ORDER BY turn, text) FILTER (WHERE role = 'assistant'), '')) AS loss_sha256,
  CAST(sum(formatted) AS BIGINT) AS formatted_chars
FROM sized GROUP BY conv_id
"""
