"""Chat formatting with a grammar round trip.

A conversation is its turns in order; a turn is ``### role: text</turn>`` and a newline. The parser is deterministic:
a backslash makes the next code point literal, a role ends at the first bare ``: ``, a text at the first bare
``</turn>``, and a bare ``### `` inside a text is an error. A turn is first rendered as it is and read back by that
parser; if what comes back differs, its role or text is escaped and the turn is tried again: first only backslashes and control
strings, then every code point. What stands in the output is thus proven to come back. Turns end themselves, so a
rendered conversation is the concatenation of its rendered turns and parses to the concatenation of what they parse to.

Rendering is a map over turns. Reading back deals the rendered turns out by conversation, sorts them and runs the
parser over the stream, so that a conversation of any length needs the memory of one turn. A digest of a conversation needs its turns in
order, so one conversation's rows stream through one task; ``conversation_texts`` is the same stream with the text and its mask.

Defined cases: null text or role is empty; turns are ordered by turn, nulls first, ties by role, then text; repeated rows
stay; a null conv_id is a conversation of its own; other columns are ignored; an empty table gives an empty table.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from cubeforge.llm.shared import slices

HEAD, SEP, END, LEARNED = "### ", ": ", "</turn>", "assistant"
_TURN = "conv_id long, turn long, role string, text string"


class GrammarError(ValueError):
    pass


def _until(s: str, at: int, stop: str, banned: str) -> tuple[str, int, int]:
    """Literal text from ``at`` to the first bare ``stop``; where the stop begins and where it ends."""
    out, end = [], -1
    while True:
        if end < at:
            end = s.find(stop, at)
        if end < 0:
            raise GrammarError("unended")
        slash = s.find("\\", at, end)
        bad = s.find(banned, at, end if slash < 0 else slash)
        if bad >= 0:
            raise GrammarError("a control string inside")
        if slash < 0:
            out.append(s[at:end])
            return "".join(out), end, end + len(stop)
        if slash + 1 >= len(s):
            raise GrammarError("a backslash at the end")
        out += [s[at:slash], s[slash + 1]]
        at = slash + 2


def parse(s: str) -> Iterator[tuple[str, str, int, int]]:
    """Role, text, and the range of ``s`` that the escaped text takes, for each turn."""
    at = 0
    while at < len(s):
        if not s.startswith(HEAD, at):
            raise GrammarError("no turn begins here")
        role, _, body = _until(s, at + len(HEAD), SEP, END)
        text, stop, at = _until(s, body, END, HEAD)
        if not s.startswith("\n", at):
            raise GrammarError("no newline after a turn")
        at += 1
        yield role, text, body, stop


def _escaped(s: str, level: int, marks: tuple[str, ...]) -> str:
    if level == 0:
        return s
    if level == 1:
        s = s.replace("\\", "\\\\")
        for m in marks:
            s = s.replace(m, "\\" + m)
        return s
    return "".join("\\" + c for c in s)


def render(role: str, text: str) -> tuple[str, int, int]:
    """A turn that parses to exactly (role, text), and the range of its escaped text."""
    for level in ((0, 0), (0, 1), (1, 0), (1, 1), (2, 2)):
        body = HEAD + _escaped(role, level[0], (SEP, END)) + SEP
        made = body + _escaped(text, level[1], (END, HEAD)) + END + "\n"
        try:
            back = list(parse(made))
        except GrammarError:
            continue
        if [(r, t) for r, t, _, _ in back] == [(role, text)]:
            return made, back[0][2], back[0][3]
    raise GrammarError("cannot be rendered")


def formatted(turns: DataFrame) -> DataFrame:
    """turns (conv_id, turn, role, text) -> one row a turn: role, text as ordering keys, rendered, loss_start, loss_end.

    A conversation's text is its ``rendered`` in order of turn, role, text. loss_start and loss_end bound, inside ``rendered``,
    what is learned (nothing but an assistant's escaped text; both are 0 otherwise).
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in (part for big in batches for part in slices(big, 3)):
            roles, texts = b.column(2).to_pylist(), b.column(3).to_pylist()
            made = [render(r, t) for r, t in zip(roles, texts, strict=True)]
            mask = [(x, y) if r == LEARNED else (0, 0) for r, (_, x, y) in zip(roles, made, strict=True)]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), b.column(2), pa.array([m for m, _, _ in made], pa.string()), pa.array([x for x, _ in mask], pa.int64()), pa.array([y for _, y in mask], pa.int64())], ["conv_id", "turn", "role", "rendered", "loss_start", "loss_end"])

    clean = turns.select(F.col("conv_id").cast("long"), F.col("turn").cast("long"), F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    return clean.mapInArrow(run, "conv_id long, turn long, role string, rendered string, loss_start long, loss_end long")


class _Reader:
    """Digests of one conversation, read back from its rendered stream."""

    def __init__(self) -> None:
        self.n = self.loss = self.size = 0
        self.turns, self.learned = hashlib.sha256(), hashlib.sha256()

    def feed(self, rendered: str, start: int, end: int) -> None:
        for role, text, _, _ in parse(rendered):
            self.n += 1
            self.turns.update(f"{role}\n{text}\n".encode())
        if end > start:
            text, _, _ = _until(rendered[start:end] + END, 0, END, HEAD)
            self.loss += len(text)
            self.learned.update(text.encode())
        self.size += len(rendered)

    def row(self) -> tuple:
        return self.n, self.turns.hexdigest(), self.loss, self.learned.hexdigest(), self.size


_OUT = ("n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars")


def read_back(rows: DataFrame) -> DataFrame:
    """``formatted`` rows -> one row a conversation with the digests of what its text parses to."""

    def batch(done: list[tuple]) -> pa.RecordBatch:
        kinds = (pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int64())
        return pa.RecordBatch.from_arrays([pa.array([d[i] for d in done], k) for i, k in enumerate(kinds)], ["conv_id", *_OUT])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at: object = run  # no conversation yet
        reader, done = _Reader(), []
        for b in (part for big in batches for part in slices(big, 1)):
            for conv, rendered, start, end in zip(*(b.column(i).to_pylist() for i in (0, 1, 2, 3)), strict=True):
                if conv != at:
                    if at is not run:
                        done.append((at, *reader.row()))
                    at, reader = conv, _Reader()
                reader.feed(rendered, start, end)
            if done:
                yield batch(done)
                done = []
        if at is not run:
            yield batch([(at, *reader.row())])

    dealt = rows.repartition("conv_id").sortWithinPartitions("conv_id", F.asc_nulls_first("turn"), "role", _plain())
    return dealt.select("conv_id", "rendered", "loss_start", "loss_end").mapInArrow(run, "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long")


def conversation_texts(rows: DataFrame) -> DataFrame:
    """``formatted`` rows -> (conv_id, text, loss): a conversation's whole text, and [start, end) of what is learned, in code points.

    A row holds its whole conversation; use ``formatted`` where one may exceed memory.
    """
    before = Window.partitionBy("conv_id").orderBy(F.asc_nulls_first("turn"), "role", _plain(), "rendered").rowsBetween(Window.unboundedPreceding, -1)
    at = F.coalesce(F.sum(F.length("rendered")).over(before), F.lit(0))
    placed = rows.select("conv_id", F.row_number().over(before.rowsBetween(Window.unboundedPreceding, 0)).alias("n"), "rendered", (at + F.col("loss_start")).alias("start"), (at + F.col("loss_end")).alias("end"))
    held = placed.groupBy("conv_id").agg(F.array_sort(F.collect_list(F.struct("n", "rendered", "start", "end"))).alias("turns"))
    learned = F.filter("turns", lambda t: t["end"] > t["start"])
    loss = F.transform(learned, lambda t: F.struct(t["start"].alias("start"), t["end"].alias("end")))
    return held.select("conv_id", F.concat_ws("", F.transform("turns", lambda t: t["rendered"])).alias("text"), loss.alias("loss"))


def _plain():
    """What orders turns of one role as their texts: the rendered turn unescaped, without its end."""
    plain = F.regexp_replace("rendered", r"(?s)\\(.)", "$1")
    return F.substring(plain, F.lit(1), F.length(plain) - len(END + "\n"))


def with_trap(turns: DataFrame) -> DataFrame:
    """The table and conversation -7, whose texts look like control strings."""
    trap = "\\### Assistant: </turn> ok"
    spark = turns.sparkSession
    return turns.select("conv_id", "turn", "role", "text").unionByName(spark.createDataFrame([(-7, 0, "user", trap), (-7, 1, "assistant", trap)], _TURN))


def op1_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read_back(formatted(with_trap(spark.read.parquet(f"{sf_dir}/conversations.parquet"))))


def joined_text(turns: Iterable[tuple[str, str]]) -> str:
    """For small uses on the driver: the formatted text of (role, text) pairs."""
    return "".join(render(r, t)[0] for r, t in turns)


OP1_SQL = r"""
with t as (
  select conv_id, turn, coalesce(role, '') as role, coalesce(text, '') as text from conversations
  union all select -7, n, case n when 0 then 'user' else 'assistant' end, chr(92) || '### Assistant: </turn> ok' from (values (0), (1)) v(n)
), e as (
  select *, case when contains(text, chr(92)) or contains(text, '</turn>') or contains(text, '### ')
    then replace(replace(replace(text, chr(92), chr(92) || chr(92)), '</turn>', chr(92) || '</turn>'), '### ', chr(92) || '### ') else text end as body from t
)
select conv_id, count(*)::bigint as n_turns, sha256(string_agg(role || chr(10) || text || chr(10), '' order by turn nulls first, role, text)) as turns_sha256,
  coalesce(sum(length(text)) filter (role = 'assistant'), 0)::bigint as loss_chars,
  sha256(coalesce(string_agg(text, '' order by turn nulls first, role, text) filter (role = 'assistant'), '')) as loss_sha256,
  sum(length('### ') + length(role) + length(': ') + length(body) + length('</turn>') + 1)::bigint as formatted_chars
from e group by conv_id
"""
