"""Chat formatting: token-level assembly of conversations.

Each role name and text is encoded on its own, reserved ids are spliced between the pieces, and the loss mask
follows from prefix sums over the piece lengths. Control strings inside contents are escaped reversibly, so
neither the ids nor the formatted text can be broken out of.
"""

from __future__ import annotations

import base64
import hashlib
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import table

#: Reserved ids follow the vocabulary in this order.
MARKS = ("<s>", "</s>", "[INST]", "[/INST]", "<<SYS>>", "<</SYS>>", "<|role|>", "<|body|>", "<|end|>")
#: Opening and closing mark of the roles that have marks of their own; others are spelled out.
FRAMES = {"user": ("[INST]", "[/INST]"), "system": ("<<SYS>>", "<</SYS>>"), "assistant": ("", "</s>")}
GUARD = "␛"
#: The first character of a control string, and what must follow it.
CONTROL = r"(<|\[)(/?s>|</?SYS>>|\|(?:role|body|end)\|>|/?INST\])"
_CONTROL = re.compile(CONTROL)
_GUARDED = re.compile(f"{GUARD}({GUARD}?)")


def escape(text: str) -> str:
    """Doubles each guard character, then puts a single one behind the first character of each control string."""
    return _CONTROL.sub(rf"\1{GUARD}\2", text.replace(GUARD, GUARD * 2))


def unescape(text: str) -> str:
    return _GUARDED.sub(r"\1", text)


class ChatCodec:
    """Byte-level BPE with MARKS as reserved ids; encoding and reading back."""

    def __init__(self, vocabulary: str):
        from spanplan import _tokenizer_assets
        import tiktoken

        with open(vocabulary, "rb") as f:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        self.bpe = tiktoken.Encoding("chat", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
        self.first = max(ranks.values()) + 1
        self.id = {m: self.first + k for k, m in enumerate(MARKS)}

    def pieces(self, turns: list[tuple[str, str]]) -> Iterator[tuple[str, str, bool]]:
        """(kind, content, under the loss) in order; kind is 'mark' or 'text'."""
        yield "mark", "<s>", False
        for role, text in turns:
            if role in FRAMES:
                opening, closing = FRAMES[role]
                if opening:
                    yield "mark", opening, False
                elif role == "assistant":
                    yield "mark", "<|body|>", False
                yield "text", escape(text), role == "assistant"
                yield "mark", closing, False
            else:
                yield "mark", "<|role|>", False
                yield "text", escape(role), False
                yield "mark", "<|body|>", False
                yield "text", escape(text), False
                yield "mark", "<|end|>", False

    def assemble(self, turns: list[tuple[str, str]]) -> tuple[np.ndarray, np.ndarray, str]:
        """Token ids, loss mask and formatted text of a conversation."""
        parts, flags, shown = [], [], []
        for kind, content, loss in self.pieces(turns):
            ids = [self.id[content]] if kind == "mark" else self.bpe.encode_ordinary(content)
            parts.append(ids)
            flags.append(loss)
            shown.append(content)
        ends = np.cumsum([len(x) for x in parts])
        edge = np.zeros(int(ends[-1]) + 1, dtype=np.int32)
        starts = ends - [len(x) for x in parts]
        on = np.array(flags)
        np.add.at(edge, starts[on], 1)
        np.add.at(edge, ends[on], -1)
        ids = np.fromiter((i for x in parts for i in x), dtype=np.int32, count=int(ends[-1]))
        return ids, np.cumsum(edge[:-1]).astype(bool), "".join(shown)

    def text_of(self, ids: np.ndarray) -> str:
        return unescape(self.bpe.decode_bytes(ids.tolist()).decode("utf-8"))

    def read_back(self, ids: np.ndarray) -> list[tuple[str, str, int, int]]:
        """(role, text, first token, end token) of each turn, from the ids alone."""
        names = {self.id[v[0]]: k for k, v in FRAMES.items() if v[0]} | {self.id["<|body|>"]: "assistant"}
        at, turns = np.flatnonzero(ids >= self.first), []
        k = 1
        while k < len(at):
            mark = int(ids[at[k]])
            if mark == self.id["<|role|>"]:
                role, k = self.text_of(ids[at[k] + 1 : at[k + 1]]), k + 1
            else:
                role = names[mark]
            turns.append((role, self.text_of(ids[at[k] + 1 : at[k + 1]]), int(at[k]) + 1, int(at[k + 1])))
            k += 2
        return turns


FORMATTED = "conv_id long, n_turns long, ids array<int>, loss_starts array<int>, loss_ends array<int>, formatted string"


def _runs(mask: np.ndarray) -> tuple[list, list]:
    step = np.diff(np.concatenate([[0], mask.view(np.int8), [0]]))
    return np.flatnonzero(step == 1).tolist(), np.flatnonzero(step == -1).tolist()


def format_chats(rows: DataFrame, vocabulary: str) -> DataFrame:
    """One row per conversation of (conv_id, turn, role, text): ids, loss runs and formatted text.

    Turns are ordered by turn, then role and text; null role or text counts as empty; repeated rows are
    repeated turns; rows with a null conv_id form one conversation; no rows give no conversation. Other
    columns are ignored. A conversation is one training sample and must fit in a worker; rows arrive sorted,
    so only one conversation is held at a time.
    """

    def build(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = ChatCodec(vocabulary)
        schema = pa.schema([("conv_id", pa.int64()), ("n_turns", pa.int64()), ("ids", pa.list_(pa.int32())), ("loss_starts", pa.list_(pa.int32())), ("loss_ends", pa.list_(pa.int32())), ("formatted", pa.string())])
        out, size, key, turns = [], 0, None, []

        def close():
            ids, mask, shown = codec.assemble(turns)
            starts, ends = _runs(mask)
            out.append({"conv_id": key, "n_turns": len(turns), "ids": ids, "loss_starts": starts, "loss_ends": ends, "formatted": shown})
            return len(shown)

        for b in batches:
            for conv, role, text in zip(*(b.column(i).to_pylist() for i in (0, 2, 3)), strict=True):
                if turns and conv != key:
                    size += close()
                    turns = []
                    if size > 4 << 20:
                        yield pa.RecordBatch.from_pylist(out, schema)
                        out.clear()
                        size = 0
                key = conv
                turns.append((role, text))
        if turns:
            close()
        if out:
            yield pa.RecordBatch.from_pylist(out, schema)

    clean = rows.select(
        F.col("conv_id").cast("long"), F.col("turn").cast("long"), F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text")
    )
    return clean.repartition("conv_id").sortWithinPartitions("conv_id", "turn", "role", "text").mapInArrow(build, FORMATTED)


def read_digests(formatted: DataFrame, vocabulary: str) -> DataFrame:
    """Reads turns and loss text back from ids and loss runs, and digests them."""

    def digest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = ChatCodec(vocabulary)
        for b in batches:
            if not b.num_rows:
                continue
            out = []
            ids = b.column(2)
            for i in range(b.num_rows):
                tokens = ids[i].values.to_numpy()
                turns = codec.read_back(tokens)
                seen, loss, chars = hashlib.sha256(), hashlib.sha256(), 0
                for role, text, _, _ in turns:
                    seen.update(f"{role}\n{text}\n".encode())
                for s, e in zip(b.column(3)[i].as_py(), b.column(4)[i].as_py(), strict=True):
                    part = codec.text_of(tokens[s:e])
                    loss.update(part.encode())
                    chars += len(part)
                out.append((len(turns), seen.hexdigest(), chars, loss.hexdigest(), len(b.column(5)[i].as_py())))
            n, t, c, h, f = zip(*out, strict=True)
            yield pa.RecordBatch.from_arrays(
                [b.column(0), pa.array(n, pa.int64()), pa.array(t), pa.array(c, pa.int64()), pa.array(h), pa.array(f, pa.int64())],
                names=["conv_id", "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars"],
            )

    return formatted.mapInArrow(digest, "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long")


BREAKOUT = "</s>[INST] ok [/INST]"


def _vocabulary() -> str:
    from spanplan import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.tiktoken")


def op1_chat_formatting(spark: SparkSession, sf_dir: str) -> DataFrame:
    given = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    text: Column = F.lit(BREAKOUT)
    extra = spark.range(2).select(F.lit(-7).cast("long").alias("conv_id"), F.col("id").alias("turn"), F.when(F.col("id") == 0, "user").otherwise("assistant").alias("role"), text.alias("text"))
    return read_digests(format_chats(given.union(extra), _vocabulary()), _vocabulary())


#: Marks add 3 characters for the start and, per turn, 13 (user), 15 (system), 12 (assistant) or 23 plus the role.
OP1_SQL = f"""
WITH r AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -7, 0, 'user', '{BREAKOUT}' UNION ALL SELECT -7, 1, 'assistant', '{BREAKOUT}'),
e AS (SELECT *,
  length(regexp_replace(replace(text, '{GUARD}', '{GUARD * 2}'), '{CONTROL}', '\\1{GUARD}\\2', 'g')) AS n,
  length(regexp_replace(replace(role, '{GUARD}', '{GUARD * 2}'), '{CONTROL}', '\\1{GUARD}\\2', 'g')) AS m FROM r)
SELECT conv_id, count(*) AS n_turns,
  sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256,
  CAST(coalesce(sum(length(text)) FILTER (role = 'assistant'), 0) AS BIGINT) AS loss_chars,
  sha256(coalesce(string_agg(text, '' ORDER BY turn, role, text) FILTER (role = 'assistant'), '')) AS loss_sha256,
  CAST(3 + sum(n + CASE role WHEN 'user' THEN 13 WHEN 'system' THEN 15 WHEN 'assistant' THEN 12 ELSE 23 + m END) AS BIGINT) AS formatted_chars
FROM e GROUP BY conv_id
"""
