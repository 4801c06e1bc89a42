"""Packing by power-of-two decomposition.

A document's ids are cut, in order, into as many full pieces as fit and then into the binary parts
of the rest, longest first.  Every piece is one sequence of a power-of-two length, so no sequence
crosses documents and none is padded.  Pieces are bucketed by length: sequence numbers run
gaplessly through the buckets, longest bucket first.

Cases: a null or empty text has the end id alone; a null ``doc_id`` keeps its row; repeated rows
are separate documents with sequences of their own; an empty table gives no rows; columns beside
``doc_id`` and ``text`` are not read.
"""

from __future__ import annotations

import re
import zlib
from collections.abc import Iterator
from functools import lru_cache

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from hetgrid.llm.common import cut

MAX_TOKENS = 2048
END_ID = 1
#: Words whose ids a worker remembers; a full memory is emptied.
REMEMBERED = 500_000
#: Pieces in one numbering group, on average.
GROUP_ROWS = 200_000
#: Groups whose totals are added up in one task.
SPAN_GROUPS = 4096

PIECES = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, part long"


@lru_cache(maxsize=2)
def _tokenizer(path: str):
    from tokenizers import Tokenizer

    return Tokenizer.from_file(path)


# Characters whose normal form is themselves and whose small letter is one letter.
PLAIN = re.compile("[\\x21-\\x7e\\xc0-\\xd6\\xd8-\\xf6\\xf8-\\u012f\\u0131-\\u017f]*")
# The tokenizer's own split, over those characters after they are made small.
SPLIT = re.compile("'s|'t|'re|'ve|'m|'ll|'d|[a-z\\xdf-\\xf6\\xf8-\\u017f]+|[0-9]|[^a-z0-9\\xdf-\\xf6\\xf8-\\u017f]+")


def _byte_letters() -> list[str]:
    """The byte-level alphabet: printable bytes stand for themselves, the others for 256 and up."""
    shown = {*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)}
    spare = iter(range(256, 512))
    return [chr(b) if b in shown else chr(next(spare)) for b in range(256)]


class Remembered(dict):
    """A memory of bytes by word, emptied when full; very long words are not kept."""

    def keep(self, word: str, found: bytes) -> bytes:
        if len(word) <= 64:
            if len(self) >= REMEMBERED:
                self.clear()
            self[word] = found
        return found


class PartIds(Remembered):
    """Ids of one part as the tokenizer splits words, from its merge model alone."""

    def __init__(self, model):
        super().__init__()
        self.tokenize, self.letters = model.tokenize, _byte_letters()

    def __missing__(self, part: str) -> bytes:
        shown = part if part.isascii() else "".join([self.letters[b] for b in part.encode()])
        return self.keep(part, b"".join([t.id.to_bytes(4, "little") for t in self.tokenize(shown)]))


class WordIds(Remembered):
    """Ids of blank-separated words as little-endian 32-bit bytes.

    Blanks always separate tokens in this tokenizer and no normalisation rule reaches over a
    blank, so a text's ids are those of its words one after another.  Words of plain letters and
    signs are split here and their parts remembered; any other word, and all that may hold a
    special token, goes through the whole tokenizer.
    """

    def __init__(self, path: str):
        super().__init__()
        tokenizer = _tokenizer(path)
        self.encode, self.parts = tokenizer.encode, PartIds(tokenizer.model)

    def __missing__(self, word: str) -> bytes:
        if PLAIN.fullmatch(word) and "<|" not in word:
            parts = self.parts
            return self.keep(word, b"".join([parts[p] for p in SPLIT.findall(word.lower())]))
        ids = self.encode(word, add_special_tokens=False).ids
        return self.keep(word, b"".join([i.to_bytes(4, "little") for i in ids]))

    def of(self, text: str | None) -> bytes:
        if not text:
            return b""
        words = text.replace("\n", " ").replace("\t", " ").split(" ")
        return b"".join([self[w] for w in words if w])


def lengths(n: int, most: int = MAX_TOKENS) -> Iterator[int]:
    """Full pieces first, then the binary parts of the rest, longest first."""
    for _ in range(n // most):
        yield most
    rest, bit = n % most, most
    while rest:
        bit >>= 1
        if rest & bit:
            yield bit
            rest ^= bit


def pieces(docs: DataFrame, tokenizer_path: str, most: int = MAX_TOKENS, with_ids: bool = False) -> DataFrame:
    """``(doc_id, start, length, ids_crc32, doc_tokens, part)`` and, if asked, ``ids`` (bytes, 4 an id)."""
    if most & (most - 1):
        raise ValueError("the longest sequence must be a power of two")
    end = END_ID.to_bytes(4, "little")

    def cut_up(batches):
        known = WordIds(tokenizer_path)
        for batch in batches:
            rows = []
            for doc, text in zip(batch["doc_id"], batch["text"], strict=True):
                ids = known.of(text) + end
                n, start = len(ids) // 4, 0
                for part, length in enumerate(lengths(n, most)):
                    piece = ids[4 * start : 4 * (start + length)]
                    row = (doc, start, length, zlib.crc32(piece), n, part)
                    rows.append((*row, piece) if with_ids else row)
                    start += length
                if len(rows) > 20_000:
                    yield _frame(rows, with_ids)
                    rows = []
            yield _frame(rows, with_ids)

    return docs.select("doc_id", "text").mapInPandas(cut_up, PIECES + ", ids binary" * with_ids)


def _frame(rows: list, with_ids: bool) -> pd.DataFrame:
    names = [x.split()[0] for x in PIECES.split(", ")] + ["ids"] * with_ids
    out = pd.DataFrame(rows, columns=names)
    return out.astype({"doc_id": "Int64"})


def pack(docs: DataFrame, tokenizer_path: str, most: int = MAX_TOKENS, with_ids: bool = False) -> DataFrame:
    """Pieces with ``sequence_id`` and ``offset``; each sequence holds one piece of its own length.

    Numbers are given in three levels: rows are counted by (length, hash group), groups are added up
    inside spans of ``SPAN_GROUPS`` groups, and only the totals of spans meet in one task.  The group
    count follows the number of pieces, so a group stays small at any size.
    """
    made = cut(pieces(docs, tokenizer_path, most, with_ids), "pieces")
    groups = max(1, made.count() // GROUP_ROWS)
    spot = F.pmod(F.xxhash64("doc_id", "start", "ids_crc32", "doc_tokens"), F.lit(groups)).cast("int")
    keyed = made.withColumn("_group", spot)
    totals = keyed.groupBy("length", "_group").agg(F.count("*").alias("_many")).withColumn("_span", F.floor(F.col("_group") / SPAN_GROUPS))
    totals = cut(totals, "totals")
    inside = Window.partitionBy("length", "_span").orderBy("_group").rowsBetween(Window.unboundedPreceding, -1)
    spans = totals.groupBy("length", "_span").agg(F.sum("_many").alias("_many"))
    ahead = Window.orderBy(F.desc("length"), "_span").rowsBetween(Window.unboundedPreceding, -1)
    spans = spans.select("length", "_span", F.coalesce(F.sum("_many").over(ahead), F.lit(0)).alias("_ahead"))
    bases = totals.withColumn("_inside", F.coalesce(F.sum("_many").over(inside), F.lit(0))).join(spans, ["length", "_span"])
    bases = bases.select("length", "_group", (F.col("_ahead") + F.col("_inside")).alias("_base"))
    order = Window.partitionBy("length", "_group").orderBy("doc_id", "start", "ids_crc32", "doc_tokens")
    numbered = keyed.withColumn("_rank", F.row_number().over(order)).hint("merge").join(bases.hint("merge"), ["length", "_group"])
    shown = ["doc_id", "start", "length", "ids_crc32", "doc_tokens"]
    return numbered.select(
        *shown,
        (F.col("_base") + F.col("_rank") - 1).alias("sequence_id"),
        F.lit(0).cast("long").alias("offset"),
        *(["ids"] if with_ids else []),
    )
