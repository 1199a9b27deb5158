"""Operator 8: chat formatting with a compiled template.

Rows of a conversation are brought together sorted by turn and rendered as a stream: chunks of text with a mark where
the model is to learn, in parts of at most about ``PART_CHARS`` characters, so that a conversation of any length needs
bounded memory (its parts are one file or sequence put together).  Control strings of the template inside texts are
escaped with ``MARK``, reversibly; ``read_conversations`` parses the output back.

Defined cases: null role or text is empty; rows of equal turn are ordered by role, then text; repeated rows are
repeated turns; a null conversation id is an id of its own; no rows give no output; other columns are not read.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from uncertain_patterns.llm.storage import frugal
from uncertain_patterns.llm.template import compile_template

MARK = "␛"
CONTROL = ("<s>", "</s>", "[INST]", "[/INST]", "[ROLE]", "[/ROLE]", "[END]")
#: User turns between [INST] marks, assistant turns between <s> and </s>, all others with their role named.
TEMPLATE = (
    "{%- for message in messages -%}"
    "{%- if message.role == 'user' -%}[INST] {{ message.text }} [/INST]"
    "{%- elif message.role == 'assistant' -%}<s>{% generation %}{{ message.text }}{% endgeneration %}</s>"
    "{%- else -%}[ROLE]{{ message.role }}[/ROLE]{{ message.text }}[END]"
    "{%- endif -%}{%- endfor -%}"
)
PART_CHARS = 1 << 20
_starts = re.compile("(?=" + "|".join(map(re.escape, CONTROL)) + ")(.)", re.S)
_marks = re.compile(MARK + "(" + MARK + "?)")
_control = re.compile("|".join(map(re.escape, CONTROL)))


def escape(text: str) -> str:
    """No control string is left: a mark stands after the first character of each, and marks of the text are doubled."""
    return _starts.sub(lambda m: m[1] + MARK, text.replace(MARK, MARK + MARK))


def unescape(text: str) -> str:
    return _marks.sub(lambda m: m[1], text)


def _conversations(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int | None, Iterator[dict]]]:
    """Conversations of sorted rows, each as a stream of messages that must be used up before the next."""

    def rows() -> Iterator[tuple]:
        for batch in batches:
            for lo in range(0, batch.num_rows, 1024):
                yield from zip(*(c.to_pylist() for c in batch.slice(lo, 1024).columns))

    it = rows()
    row = next(it, None)

    def messages(conv_id: int | None) -> Iterator[dict]:
        nonlocal row
        while row is not None and row[0] == conv_id:
            message = {"role": escape(row[1] or ""), "text": escape(row[2] or "")}
            row = next(it, None)
            yield message

    while row is not None:
        conv_id = row[0]
        yield conv_id, messages(conv_id)


def format_conversations(turns: DataFrame, template: str = TEMPLATE, id_col: str = "conv_id") -> DataFrame:
    """(conv_id, part, formatted, learn): parts of each conversation in order, and in each the [start, end) stretches
    of characters that the model learns.  One exchange by conversation; parts of one stay together and in order."""
    compile_template(template)  # a faulty template fails here

    def render(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        run = compile_template(template)
        kinds = (pa.int64(), pa.int32(), pa.string(), pa.list_(pa.list_(pa.int32())))
        rows: list[tuple] = []
        held = 0

        def flush() -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), kinds)], names=["conv_id", "part", "formatted", "learn"])

        for conv_id, messages in _conversations(batches):
            chunks: list[str] = []
            spans: list[list[int]] = []
            size = part = 0
            for text, learn in run({"messages": messages}):
                if learn and text:
                    spans.append([size, size + len(text)])
                chunks.append(text)
                size += len(text)
                if size >= PART_CHARS:
                    rows.append((conv_id, part, "".join(chunks), spans))
                    yield flush()
                    rows, held = [], 0
                    chunks, spans, size, part = [], [], 0, part + 1
            if size or not part:
                rows.append((conv_id, part, "".join(chunks), spans))
                held += size
            if held > PART_CHARS:
                yield flush()
                rows, held = [], 0
        if rows:
            yield flush()

    sorted_turns = (
        turns.select(F.col(id_col).cast("bigint").alias("conv_id"), "turn", "role", "text")
        .repartition("conv_id")
        .sortWithinPartitions("conv_id", "turn", "role", "text")
        .select("conv_id", "role", "text")
    )
    return sorted_turns.mapInArrow(frugal(render), "conv_id bigint, part int, formatted string, learn array<array<int>>")


def parse_turns(parts: Iterable[str]) -> Iterator[tuple[str, list[str]]]:
    """(role, text pieces) of each turn of the standard template, from the parts of one conversation in order."""
    rest, role, held = "", None, []
    for part in parts:
        rest += part
        while m := _control.search(rest):
            before, sign, rest = rest[: m.start()], m[0], rest[m.end() :]
            if sign in ("[INST]", "<s>", "[ROLE]"):
                role, held = {"[INST]": "user", "<s>": "assistant", "[ROLE]": ""}[sign], []
            elif sign == "[/ROLE]":
                role, held = unescape("".join(held) + before), []
            else:
                held.append(before)
                text = "".join(held)
                yield role, unescape(text[1:-1] if sign == "[/INST]" else text)
                role, held = None, []
        # a control string may be cut by the part's end
        keep = max(map(len, CONTROL)) - 1
        if len(rest) > keep:
            held.append(rest[:-keep])
            rest = rest[-keep:]


def conversation_digests(formatted: DataFrame) -> DataFrame:
    """Of each conversation, read back from its parts: turns, learned text and sizes.  No shuffle: parts follow each other."""

    def digest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def parts() -> Iterator[tuple]:
            for batch in batches:
                for i in range(batch.num_rows):
                    yield tuple(c[i].as_py() for c in batch.columns)

        names = ["conv_id", "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars"]
        kinds = (pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int64())
        it, rows = parts(), []
        row = next(it, None)
        while row is not None:
            conv_id, sums = row[0], {"turns": hashlib.sha256(), "loss": hashlib.sha256(), "n": 0, "loss_chars": 0, "chars": 0}

            def texts() -> Iterator[str]:
                nonlocal row
                while True:
                    sums["chars"] += len(row[2])
                    for start, end in row[3]:
                        learned = unescape(row[2][start:end])
                        sums["loss"].update(learned.encode())
                        sums["loss_chars"] += len(learned)
                    yield row[2]
                    row = next(it, None)
                    if row is None or row[1] == 0:
                        return

            for role, text in parse_turns(texts()):
                sums["turns"].update(f"{role}\n{text}\n".encode())
                sums["n"] += 1
            rows.append((conv_id, sums["n"], sums["turns"].hexdigest(), sums["loss_chars"], sums["loss"].hexdigest(), sums["chars"]))
            if len(rows) == 4096 or row is None:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), kinds)], names=names)
                rows = []

    return formatted.mapInArrow(frugal(digest), "conv_id bigint, n_turns bigint, turns_sha256 string, loss_chars bigint, loss_sha256 string, formatted_chars bigint")
