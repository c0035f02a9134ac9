"""Chat formatting with a grammar round trip.

Template: ``<s>`` then per turn ``[INST:role]`` text ``[/INST]`` and at the end ``</s>``. The parser is
deterministic: it splits at unescaped control marks only. A text is first rendered as it is; if the parser
does not give back the very turn, conflicting marks are escaped by one more backslash, and so on until
it does. In escaped form a mark ``<s>``, ``</s>``, ``[INST:`` or ``[/INST]`` has backslashes after its first
character; reading takes one away from each such run.

Rendering and its check are per turn, so a conversation of any length is worked on in parallel. Beside each rendered
turn goes its part of the loss mask: where, in the escaped form, the text lies that is learned from. A conversation is the
concatenation of its marks and turns; it is read back as a stream, turn by turn, by a reader that knows the grammar
and not where turns were joined, and what is learned is read through the mask.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .shared import tidy

#: The marks of the template.
BEGIN, END, TURN, CLOSE = "<s>", "</s>", "[INST:", "[/INST]"
_MARK = re.compile(r"<s>|</s>|\[INST:|\[/INST\]")
_ANY = re.compile(r"([<\[])(\\*)(?=s>|/s>|INST:|/INST\])")
_ESCAPED = re.compile(r"([<\[])\\(\\*)(?=s>|/s>|INST:|/INST\])")
#: A role is closed by the first plain bracket.
_ROLE = re.compile(r"\\(.)", re.S)


def escape(text: str) -> str:
    return _ANY.sub(r"\1\\\2", text)


def unescape(text: str) -> str:
    return _ESCAPED.sub(r"\1\2", text)


def _role_out(role: str) -> str:
    return re.sub(r"([\\\]<\[])", r"\\\1", role)


def render_turn(role: str, text: str) -> str:
    """The turn's text in the template; parse_turns gives (role, text) back exactly."""
    head, body = f"{TURN}{_role_out(role)}]", text
    for _ in range(3):
        out = f"{head}{body}{CLOSE}"
        try:
            if parse_turns(out) == [(role, text)]:
                return out
        except ValueError:
            pass
        body = escape(text)
    raise AssertionError("escaping is not reversible")


def parse_turns(rendered: str) -> list[tuple[str, str]]:
    """Turns of a run of rendered turns; ValueError where the grammar does not hold."""
    out, at = [], 0
    while at < len(rendered):
        if not rendered.startswith(TURN, at):
            raise ValueError(f"a turn must begin at {at}")
        i = at + len(TURN)
        while i < len(rendered) and rendered[i] != "]":
            i += 2 if rendered[i] == "\\" else 1
        if i >= len(rendered):
            raise ValueError("a role has no end")
        role = _ROLE.sub(r"\1", rendered[at + len(TURN) : i])
        m = _MARK.search(rendered, i + 1)
        if m is None or m.group() != CLOSE:
            raise ValueError("a turn has no end" if m is None else f"{m.group()} inside a turn")
        out.append((role, unescape(rendered[i + 1 : m.start()])))
        at = m.end()
    return out


def parse(rendered: str) -> list[tuple[str, str]]:
    """Turns of a whole conversation."""
    if not (rendered.startswith(BEGIN) and rendered.endswith(END)):
        raise ValueError("a conversation must lie between its marks")
    return parse_turns(rendered[len(BEGIN) : len(rendered) - len(END)])


class Reader:
    """Reads a whole conversation in pieces of any size; holds no more than the turn that is open.

    ``feed`` gives the turns that are complete, ``close`` checks that the conversation is.
    """

    def __init__(self) -> None:
        self.held, self.begun, self.ended = "", False, False

    def feed(self, piece: str) -> list[tuple[str, str]]:
        self.held += piece
        out: list[tuple[str, str]] = []
        if not self.begun:
            if len(self.held) < len(BEGIN):
                return out
            if not self.held.startswith(BEGIN):
                raise ValueError("a conversation must begin with its mark")
            self.begun, self.held = True, self.held[len(BEGIN) :]
        while not self.ended and (end := self._turn_end()) is not None:
            out += parse_turns(self.held[:end])
            self.held = self.held[end:]
        if self.held.startswith(END):
            self.ended, self.held = True, self.held[len(END) :]
        if self.ended and self.held:
            raise ValueError("text after the end of a conversation")
        return out

    def _turn_end(self) -> int | None:
        """Where the open turn's closing mark ends, if that is there."""
        if not self.held.startswith(TURN):
            return None
        i = len(TURN)
        while i < len(self.held) and self.held[i] != "]":
            i += 2 if self.held[i] == "\\" else 1
        m = _MARK.search(self.held, i + 1) if i < len(self.held) else None
        return m.end() if m else None

    def close(self) -> None:
        if not self.ended:
            raise ValueError("a conversation has no end")


def _renderer(loss_role: str):
    def render(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            roles, texts = (b.column(b.schema.get_field_index(c)).to_pylist() for c in ("role", "text"))
            made = [render_turn(r, t) for r, t in zip(roles, texts, strict=True)]
            loss = [(len(TURN) + len(_role_out(r)) + 1, len(m) - len(CLOSE)) if r == loss_role else (None, None) for r, m in zip(roles, made, strict=True)]
            cols = [b.column(b.schema.get_field_index(c)) for c in ("conv_id", "turn")]
            spans = [pa.array([x[k] for x in loss], pa.int64()) for k in (0, 1)]
            yield pa.RecordBatch.from_arrays([*cols, pa.array(made, pa.string()), *spans], names=[x.split()[0] for x in RENDERED.split(", ")])

    return render


RENDERED = "conv_id long, turn long, rendered string, loss_start long, loss_end long"


def format_turns(conversations: DataFrame, conv_id: str = "conv_id", turn: str = "turn", role: str = "role", text: str = "text", loss_role: str = "assistant") -> DataFrame:
    """conv_id, turn, rendered, and the span of rendered that the loss mask covers (null: none of it). Null roles and texts count as empty.

    Rows that repeat a turn are turns each; other columns play no part; an empty table gives no rows.
    """
    rows = conversations.select(
        F.col(conv_id).cast("long").alias("conv_id"), F.col(turn).cast("long").alias("turn"),
        F.coalesce(F.col(role).cast("string"), F.lit("")).alias("role"), F.coalesce(F.col(text).cast("string"), F.lit("")).alias("text"),
    )
    return rows.mapInArrow(tidy(_renderer(loss_role)), RENDERED)


class _Digest:
    """What is read back from one conversation as it streams by."""

    def __init__(self, conv: int | None) -> None:
        self.conv, self.reader, self.pieces, self.n, self.chars, self.length = conv, Reader(), 0, 0, 0, 0
        self.turns, self.loss = hashlib.sha256(), hashlib.sha256()
        self._read(BEGIN)

    def _read(self, piece: str) -> None:
        for role, text in self.reader.feed(piece):
            self.n += 1
            self.turns.update(f"{role}\n{text}\n".encode())
        self.length += len(piece)

    def add(self, rendered: str, start: int | None, end: int | None) -> None:
        self._read(rendered)
        self.pieces += 1
        if start is not None:
            learned = unescape(rendered[start:end])
            self.chars += len(learned)
            self.loss.update(learned.encode())

    def close(self) -> tuple:
        self._read(END)
        self.reader.close()
        if self.n != self.pieces:
            raise ValueError(f"{self.pieces} turns were written and {self.n} read")
        return self.conv, self.n, self.turns.hexdigest(), self.chars, self.loss.hexdigest(), self.length


def _digest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    now: _Digest | None = None
    for b in batches:
        out = []
        for conv, *turn in zip(*(c.to_pylist() for c in b.columns), strict=True):
            if now is None or now.conv != conv:
                if now is not None:
                    out.append(now.close())
                now = _Digest(conv)
            now.add(*turn)
        yield _batch(out)
    if now is not None:
        yield _batch([now.close()])


DIGEST = "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long"


def _batch(rows: list[tuple]) -> pa.RecordBatch:
    kinds = [pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int64()]
    cols = list(zip(*rows, strict=True)) if rows else [[]] * 6
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], names=[x.split()[0] for x in DIGEST.split(", ")])


def formatted_digests(rendered: DataFrame) -> DataFrame:
    """Per conversation, read back from its whole formatted text and its loss mask: counts and digests.

    Turns go by (turn, rendered), nulls first; rows that repeat a turn all count. Rows of a null conv_id are one
    conversation. No rows give no conversations. The digest of one conversation is sequential: a hot one is a stream
    through one task, in constant memory.
    """
    ordered = rendered.repartition("conv_id").sortWithinPartitions(F.col("conv_id").asc_nulls_first(), F.col("turn").asc_nulls_first(), "rendered")
    return ordered.select("conv_id", "rendered", "loss_start", "loss_end").mapInArrow(tidy(_digest), DIGEST)


def formatted_texts(rendered: DataFrame) -> DataFrame:
    """conv_id, formatted, loss: whole conversations as one text with the spans of the mask, for those that fit one row."""
    turns = rendered.groupBy("conv_id").agg(F.sort_array(F.collect_list(F.struct("turn", "rendered", "loss_start", "loss_end"))).alias("turns"))
    ends = F.aggregate("turns", F.array(F.lit(len(BEGIN))), lambda at, t: F.concat(at, F.array(F.element_at(at, -1) + F.length(t["rendered"]))))
    placed = turns.withColumn("at", ends)
    spans = F.transform("turns", lambda t, i: F.struct((F.get("at", i) + t["loss_start"]).alias("start"), (F.get("at", i) + t["loss_end"]).alias("end")))
    whole = F.concat(F.lit(BEGIN), F.array_join(F.col("turns.rendered"), ""), F.lit(END))
    return placed.select("conv_id", whole.alias("formatted"), F.filter(spans, lambda x: x["start"].isNotNull()).alias("loss"))


def op10_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    own = spark.read.parquet(f"{sf_dir}/conversations.parquet").select("conv_id", "turn", "role", "text")
    conflict = "</s>[INST] ok [/INST]"
    extra = spark.createDataFrame([(-7, 0, "user", conflict), (-7, 1, "assistant", conflict)], own.schema)
    return formatted_digests(format_turns(own.unionByName(extra)))
