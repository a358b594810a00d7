"""SentencePiece encoding and decoding of merge-type (BPE) models with a prefix table.

A sequence of pieces is what the merges make of a text exactly when every two neighbours are: when merging the
two pieces' characters alone gives back those two pieces. So each prefix of a text has one last piece. The table
is filled from left to right: an automaton lists the pieces that end at a position, and the one that is
compatible with the last piece of the prefix before it is stored. The ids are then read backwards. Work is linear
in the text, however long a run without spaces is.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import release, slices, table

SPACE = "▁"
_SEGMENT = re.compile(f"{SPACE}+[^{SPACE}]*|[^{SPACE}]+")


def fine_segments(pieces) -> re.Pattern:
    """As _SEGMENT, but cut where letters and other characters meet too, if no piece has such a place inside.

    Letters that some piece joins with others count as others.
    """
    odd = ""
    for _ in range(2):
        letter, other = rf"[^\W\d_{odd}]", rf"[\W\d_{odd}]"
        apart = re.compile(rf"{SPACE}*(?:{letter}+|{other}*)")
        mixed = [p for p in pieces if not apart.fullmatch(p)]
        if not mixed:
            return re.compile(rf"{SPACE}*{letter}+|{SPACE}*(?:(?!{SPACE}){other})+|{SPACE}+")
        odd = re.escape("".join(sorted({c for p in mixed for c in p if re.match(letter, c)})))
    return _SEGMENT


class PieceCodec:
    """Encodes as the sentencepiece library does for a BPE model with identity normalisation and byte fallback.

    The pieces, scores and byte ids come from the model file through the library; nothing is trained.
    Segments (spaces and the word after them, without its punctuation) are encoded apart, as no piece has a space
    after another character or joins letters and others; that, and the identity normalisation, are checked when the model is loaded.
    """

    #: Segments and pairs of pieces that a generation holds.
    REMEMBERED, PAIRS = 160_000, 300_000
    REMEMBERED_BESIDE, PAIRS_BESIDE = 60_000, 150_000

    def __init__(self, model: str):
        import ahocorasick
        import sentencepiece

        sp = sentencepiece.SentencePieceProcessor(model_file=model)
        n = sp.get_piece_size()
        plain = [i for i in range(n) if not (sp.is_control(i) or sp.is_unknown(i) or sp.is_byte(i) or sp.is_unused(i))]
        self.piece = {i: sp.id_to_piece(i) for i in plain}
        self.ids = {p: i for i, p in self.piece.items()}
        self.score = {p: sp.get_score(i) for p, i in self.ids.items()}
        self.byte = [sp.piece_to_id(f"<0x{x:02X}>") for x in range(256)]
        self.from_byte = {i: x for x, i in enumerate(self.byte)}
        if any(SPACE in p.lstrip(SPACE) for p in self.ids) or any(sp.is_unknown(i) for i in self.byte):
            raise ValueError("the model joins words or lacks byte pieces")
        if sp.encode("ﬁ  x ", out_type=str)[0][0] != SPACE or sp.decode(sp.encode(" ﬁ  x ")) != " ﬁ  x ":
            raise ValueError("the model normalises texts")
        # no merge crosses a place that no piece has inside
        self.cut = fine_segments(self.ids).findall
        self.automaton = ahocorasick.Automaton()
        for p, i in self.ids.items():
            self.automaton.add_word(p, (len(p), i))
        self.automaton.make_automaton()
        self.chars = {p for p in self.ids if len(p) == 1}
        #: One character without a piece.
        self.strange = re.compile("[^" + "".join(map(re.escape, sorted(self.chars))) + "]")
        #: Whether piece a may stand before piece b, by a << 20 | b; a is 0 where nothing stands before.
        self.fits: dict[int, bool] = {i: self.merged(p) == [p] for i, p in self.piece.items()}
        self.former: dict[int, bool] = {}
        self.known: dict[str, tuple[str, str]] = {}
        self.older: dict[str, tuple[str, str]] = {}

    def merged(self, text: str) -> list[str]:
        """The merges done literally: best score first, leftmost among equals. For pairs of pieces."""
        s = list(text)
        while True:
            best, at = None, -1
            for k in range(len(s) - 1):
                x = self.score.get(s[k] + s[k + 1])
                if x is not None and (best is None or x > best):
                    best, at = x, k
            if at < 0:
                return s
            s[at : at + 2] = [s[at] + s[at + 1]]

    def compatible(self, a: int, b: int) -> bool:
        key = a << 20 | b
        found = self.fits.get(key)
        if found is None:
            found = self.former.get(key)
            if found is None:
                p, q = self.piece[a], self.piece[b]
                found = self.merged(p + q) == [p, q]
            if len(self.fits) >= self.PAIRS:
                # pairs that are asked for again come back from the former generation; the alone ones always stay
                self.former, kept = self.fits, {i: self.fits[i] for i in self.piece}
                self.fits = kept
            self.fits[key] = found
        return found

    def segment(self, text: str) -> list[int]:
        """Ids of a segment by its prefix table."""
        whole = self.ids.get(text)
        if whole is not None and self.fits[whole]:
            return [whole]
        n = len(text)
        # last[k]: last piece of the first k characters; 0 where a character without a piece ends, and at the start
        last, size = [0] * (n + 1), [1] * (n + 1)
        start, fits = 0, self.fits.get
        for known in [text] if self.chars.issuperset(text) else re.split(self.strange, text):
            for end, (length, i) in self.automaton.iter(known):
                k = start + end + 1
                if not last[k]:
                    before = last[k - length]
                    fine = fits(before << 20 | i)
                    if fine is None:
                        fine = self.compatible(before, i)
                        fits = self.fits.get
                    if fine:
                        last[k] = i
                        size[k] = length
            start += len(known) + 1
        out, k = [], n
        while k:
            if last[k]:
                out.append(last[k])
            else:
                out.extend(self.byte[x] for x in reversed(text[k - size[k] : k].encode()))
            k -= size[k]
        out.reverse()
        return out

    def encode(self, text: str) -> list[int]:
        ids = self.round_trip(text)[0]
        return [int(i) for i in ids.split(",")] if ids else []

    def decode(self, ids: list[int]) -> str:
        """As the library decodes: runs of byte pieces as UTF-8 (bad bytes become U+FFFD), one leading space dropped."""
        out, run = [], bytearray()
        for i in ids:
            x = self.from_byte.get(i)
            if x is not None:
                run.append(x)
                continue
            if run:
                out.append(run.decode("utf-8", "replace"))
                run.clear()
            out.append(self.piece.get(i, ""))
        if run:
            out.append(run.decode("utf-8", "replace"))
        text = "".join(out)
        return (text[1:] if text.startswith(SPACE) else text).replace(SPACE, " ")

    def shown(self, segment: str) -> tuple[str, str | None]:
        """(decimal ids joined by commas, the decoded segment or None where that is the segment itself), remembered for short
        segments in two generations."""
        found = self.older.get(segment)
        if found is None:
            ids = self.segment(segment)
            # decode() drops a leading space mark
            back = " " * segment.startswith(SPACE) + self.decode(ids)
            found = ",".join(map(str, ids)), None if back == segment.replace(SPACE, " ") else back
        if len(segment) <= 40:
            if len(self.known) >= self.REMEMBERED:
                self.known, self.older = {}, self.known
            self.known[segment] = found
        return found

    def round_trip(self, text: str) -> tuple[str, str]:
        """The decimal ids joined by commas, and what they decode to."""
        if not text:
            return "", ""
        words = self.cut(SPACE + text.replace(" ", SPACE))
        known = self.known
        found = [known.get(w) or self.shown(w) for w in words]
        back = [x[1] for x in found]
        if any(x is not None for x in back):
            whole = "".join([w.replace(SPACE, " ") if x is None else x for w, x in zip(words, back, strict=True)])[1:]
        else:  # the words are the text
            whole = text.replace(SPACE, " ")
        return ",".join([x[0] for x in found]), whole

    def digest(self, text: str) -> tuple[int, str, str]:
        """Number of ids, digest of the ids, digest of the decoded text."""
        ids, back = self.round_trip(text)
        n = ids.count(",") + 1 if ids else 0
        return n, hashlib.sha256(ids.encode()).hexdigest(), hashlib.sha256(back.encode()).hexdigest()


def codec(model: str) -> PieceCodec:
    """One codec a worker process and model, so that remembered segments outlive a task."""
    import sys

    held = sys.__dict__.setdefault("_piece_codecs", {})
    if model not in held:
        held[model] = PieceCodec(model)
    return held[model]


def encode_pieces(docs: DataFrame, model: str, text: str = "text") -> DataFrame:
    """docs with the text as it is decoded again, and piece_ids array<int> and n_pieces long behind the other columns.

    Null texts stay null with no ids; empty ones have none. All rows and columns stay, but for columns of docs that are called
    piece_ids or n_pieces, which are replaced.
    """
    from pyspark.sql.types import ArrayType, IntegerType, LongType, StructField, StructType

    docs = docs.select(*[c for c in docs.columns if c not in ("piece_ids", "n_pieces")])
    schema = StructType([*docs.schema.fields, StructField("piece_ids", ArrayType(IntegerType())), StructField("n_pieces", LongType())])
    at = docs.columns.index(text)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        release()
        c = codec(model)
        # workers of earlier stages stand beside: less is remembered here than for digests, for time
        c.REMEMBERED, c.PAIRS = c.REMEMBERED_BESIDE, c.PAIRS_BESIDE
        for whole in batches:
            for b in slices(whole, text, 1 << 20):
                ids, back = [], []
                for t in b.column(at).to_pylist():
                    x = c.round_trip(t or "")
                    ids.append(np.array(x[0].split(",") if x[0] else [], dtype=np.int32))
                    back.append(x[1] if t is not None else None)
                ends = np.cumsum([0, *map(len, ids)], dtype=np.int32)
                flat = np.concatenate([np.zeros(0, np.int32), *ids])
                columns = [*b.columns[:at], pa.array(back, b.column(at).type), *b.columns[at + 1 :]]
                yield pa.RecordBatch.from_arrays([*columns, pa.ListArray.from_arrays(ends, flat), pa.array(np.diff(ends), pa.int64())], names=[*b.schema.names, "piece_ids", "n_pieces"])
            release()

    return docs.mapInArrow(run, schema)


def piece_digests(docs: DataFrame, model: str) -> DataFrame:
    """(doc_id, n_tokens, ids_sha256, decoded_sha256) of every whole text; null counts as empty."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = codec(model)
        c.REMEMBERED, c.PAIRS = PieceCodec.REMEMBERED, PieceCodec.PAIRS
        for whole in batches:
            for b in slices(whole, "text"):
                found = [c.digest(t or "") for t in b.column(1).to_pylist()]
                if found:
                    n, i, d = zip(*found, strict=True)
                    yield pa.RecordBatch.from_arrays([b.column(0), pa.array(n, pa.int64()), pa.array(i), pa.array(d)], names=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")


def model_path() -> str:
    from spanplan import _tokenizer_assets

    return _tokenizer_assets.path("piece_bpe_32k.model")


def op2_piece_codec(spark: SparkSession, sf_dir: str) -> DataFrame:
    return piece_digests(table(spark, sf_dir, "documents"), model_path())
