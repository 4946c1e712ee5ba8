"""Packing token pieces into fixed windows by non-negative least squares over length combinations.

Every document becomes token ids and an end mark, cut into pieces of at most one window. What the driver sees is the
histogram of piece lengths (at most ``window`` numbers). It enumerates shallow combinations of lengths that fill the
window, solves for repeat counts by non-negative least squares against the histogram, rounds them down, and packs the
residual counts greedily. A pattern then owns a range of ranks for each of its lengths, so each piece finds its sequence
from its length and its rank among the pieces of that length, without any global sort.
"""

from __future__ import annotations

import json
import struct
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from pathviews.llm.common import documents, extended, remembered, written

WINDOW = 2048
END_ID = 1
#: Words and word parts whose ids a worker remembers; beyond that a memory starts afresh.
CACHE_WORDS = 250_000
CACHE_PARTS = 350_000
PIECES = "start long, length long, ids_crc32 long, doc_tokens long, part int, local_rank long"
#: Python's split() takes these for white space, the tokenizer doesn't.
NOT_SPACE = "\x1c\x1d\x1e\x1f"


#: Marks that form one token run of their own behind a word (all ASCII punctuation but the apostrophe).
MARKS = "!\"#$%&()*+,-./:;<=>?@[\\]^_`{|}~"
#: Below this, letters are their own composed form and lower-case one by one.
PLAIN_BELOW = "\u0130"


def _byte_letters() -> dict[int, int]:
    """The printable stand-ins that byte-level vocabularies use for bytes."""
    own = [*range(33, 127), *range(161, 173), *range(174, 256)]
    return {b: b for b in own} | {b: 256 + i for i, b in enumerate(b for b in range(256) if b not in set(own))}


#: The rules of a vocabulary whose words may be tokenized one by one.
BY_WORDS = {
    "normalizer": {"type": "Sequence", "normalizers": [{"type": "NFC"}, {"type": "Replace", "pattern": {"Regex": "\\s+"}, "content": " "}, {"type": "Lowercase"}]},
    "pre_tokenizer": {
        "type": "Sequence",
        "pretokenizers": [
            {"type": "Split", "pattern": {"Regex": "'s|'t|'re|'ve|'m|'ll|'d|[\\p{L}]+|[\\p{N}]|[^\\s\\p{L}\\p{N}]+"}, "behavior": "Removed", "invert": True},
            {"type": "ByteLevel", "add_prefix_space": False, "trim_offsets": True, "use_regex": False},
        ],
    },
}


class WordTokenizer:
    """Token ids of whole texts as little-endian 32-bit bytes, with bounded memories of words and word parts.

    Under the rules ``BY_WORDS`` no token spans white space, so a text's ids are those of its words in turn. A word of
    plain letters with marks behind it is a part of letters and a part of marks, whose ids the vocabulary's model gives by
    itself; any other word goes through the whole tokenizer, as does every text under a vocabulary of other rules.
    """

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        with open(path, encoding="utf-8") as f:
            given = json.load(f)
        self.by_words = all(given.get(k) == rule for k, rule in BY_WORDS.items()) and given["model"].get("type") == "BPE"
        self.model = self.tokenizer.model
        self.letters = _byte_letters()
        self.words: dict[str, bytes] = {}
        self.parts: dict[str, bytes] = {"": b""}

    def _encode(self, text: str) -> bytes:
        return np.array(self.tokenizer.encode(text, add_special_tokens=False).ids, "<u4").tobytes()

    def _part(self, part: str) -> bytes:
        if len(self.parts) > CACHE_PARTS:
            self.parts = {"": b""}
        shown = part.encode().decode("latin-1").translate(self.letters)
        ids = [t.id for t in self.model.tokenize(shown)]
        found = self.parts[part] = struct.pack(f"<{len(ids)}I", *ids)
        return found

    def ids(self, text: str) -> bytes:
        if not self.by_words or "<|" in text or any(c in text for c in NOT_SPACE):
            return self._encode(text)
        try:
            text.encode("latin-1")
        except UnicodeEncodeError:
            plain = False
        else:
            # these letters are their own composed form, and lower-case one by one
            plain, text = True, text.lower()
        words, known = text.split(), self.words
        new = [w for w in words if w not in known]
        if new:
            if len(known) + len(new) > CACHE_WORDS:
                known = self.words = {}
                new = words
            for w in new:
                core = w.rstrip(MARKS)
                if not core or core.isalpha() and (plain or max(core) < PLAIN_BELOW):
                    marks = w[len(core) :]
                    core = core if plain else core.lower()
                    head, tail = self.parts.get(core), self.parts.get(marks)
                    known[w] = (self._part(core) if head is None else head) + (self._part(marks) if tail is None else tail)
                else:
                    known[w] = self._encode(w)
        return b"".join([known[w] for w in words])


def tokenizer_of(path: str) -> WordTokenizer:
    """One tokenizer for all tasks that a worker runs, so that its memories last."""
    return remembered(f"tokenizer {path}", lambda: WordTokenizer(path))


def pieces(docs: DataFrame, tokenizer_path: str, window: int = WINDOW, id_col: str = "doc_id") -> DataFrame:
    """One row per piece: id, start, length, crc of its ids, the document's tokens, and its rank by length in its task.

    Null and empty texts have the end mark alone: one piece of length 1.
    """
    schema = extended(docs.select(id_col), PIECES)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = tokenizer_of(tokenizer_path)
        part = TaskContext.get().partitionId()
        ranks = np.zeros(window + 1, np.int64)
        end = np.array([END_ID], "<u4").tobytes()
        for batch in batches:
            rows, out = [], ([], [], [], [], [])
            for i, text in enumerate(batch.column("text")):
                ids = words.ids(text.as_py() or "") + end
                total = len(ids) // 4
                for start in range(0, total, window):
                    part_ids = ids[4 * start : 4 * (start + window)]
                    n = len(part_ids) // 4
                    rows.append(i)
                    for column, value in zip(out, (start, n, zlib.crc32(part_ids), total, int(ranks[n])), strict=True):
                        column.append(value)
                    ranks[n] += 1
            ids_of = batch.column(id_col).take(pa.array(rows, pa.int64()))
            start, length, crc, total, rank = (pa.array(x, pa.int64()) for x in out)
            yield pa.RecordBatch.from_arrays([ids_of, start, length, crc, total, pa.array([part] * len(rows), pa.int32()), rank], schema=pa.schema([pa.field(id_col, ids_of.type), ("start", pa.int64()), ("length", pa.int64()), ("ids_crc32", pa.int64()), ("doc_tokens", pa.int64()), ("part", pa.int32()), ("local_rank", pa.int64())]))

    return docs.select(id_col, "text").mapInArrow(work, schema)


@dataclass
class Plan:
    """Patterns of lengths with their repeats, as rows (length, first_rank, end_rank, first_sequence, offset)."""

    rows: list[tuple[int, int, int, int, int]]
    sequences: int
    padding: int


def combinations(window: int, depth_step: int = 32) -> np.ndarray:
    """Columns of up to three lengths that fill the window exactly: all pairs, and triples whose middle is on a grid."""
    found = {(window, 0, 0)} | {(a, window - a, 0) for a in range((window + 1) // 2, window)}
    for a in range(-(-window // 3), window - 1):
        for b in range(depth_step, a + 1, depth_step):
            c = window - a - b
            if 0 < c <= b:
                found.add((a, b, c))
            elif c > b:
                found.add((a, c, b) if c <= a else (c, a, b))
    return np.array(sorted(found), np.int64)


def nonnegative_repeats(columns: np.ndarray, counts: np.ndarray, rounds: int = 400) -> np.ndarray:
    """x >= 0 that makes the combinations' lengths match the histogram in the least-squares sense, each length weighted
    by its tokens (accelerated projected gradient; the matrix has three entries a column)."""
    size = len(counts)
    weight = np.arange(size, dtype=float)
    weight /= max(1.0, weight.max())
    weight[0] = 0
    target = counts * weight
    flat = columns.ravel()
    degree = np.bincount(flat, minlength=size) * weight**2
    step = 1 / max(1e-12, 4 * degree.max())
    x = np.zeros(len(columns))
    y, t = x.copy(), 1.0
    for _ in range(rounds):
        have = np.bincount(flat, np.repeat(y, columns.shape[1]), size) * weight
        slope = ((have - target) * weight)[columns].sum(axis=1)
        new = np.maximum(0, y - step * slope)
        t_new = (1 + (1 + 4 * t * t) ** 0.5) / 2
        y = new + (t - 1) / t_new * (new - x)
        x, t = new, t_new
    return x


def plan(histogram: dict[int, int], window: int = WINDOW) -> Plan:
    """A packing plan for a histogram of piece lengths; every piece gets exactly one place."""
    left = np.zeros(window + 1, np.int64)
    for length, count in histogram.items():
        left[length] = count
    used = np.zeros(window + 1, np.int64)
    rows: list[tuple[int, int, int, int, int]] = []
    sequences = padding = 0

    def place(lengths: list[int], repeats: int) -> None:
        nonlocal sequences, padding
        offset = 0
        for n in lengths:
            rows.append((n, int(used[n]), int(used[n]) + repeats, sequences, offset))
            used[n] += repeats
            left[n] -= repeats
            offset += n
        sequences += repeats
        if offset & (offset - 1):
            padding += repeats * (window - offset)

    if left[window]:
        place([window], int(left[window]))
    columns = combinations(window)
    columns = columns[(left[columns] > 0).sum(axis=1) == (columns > 0).sum(axis=1)]
    if len(columns):
        for column, repeats in zip(columns, np.floor(nonnegative_repeats(columns, left.astype(float)) + 1e-6).astype(np.int64), strict=True):
            lengths, need = np.unique(column[column > 0], return_counts=True)
            repeats = min(int(repeats), int((left[lengths] // need).min()))
            if repeats > 0:
                # equal lengths in one pattern take consecutive ranges
                place([int(n) for n in column if n], repeats)
    while left.any():
        open_, lengths, take = window, [], left.copy()
        while open_ > 0:
            fits = np.flatnonzero(take[1 : open_ + 1])
            if not len(fits):
                break
            n = int(fits[-1]) + 1
            lengths.append(n)
            take[n] -= 1
            open_ -= n
        sizes, need = np.unique(lengths, return_counts=True)
        place(lengths, int((left[sizes] // need).min()))
    return Plan(rows, sequences, padding)


def pack(docs: DataFrame, tokenizer_path: str, window: int = WINDOW, id_col: str = "doc_id") -> DataFrame:
    """Pieces of all documents with sequence_id and offset.

    Only id and text are read, so clashing extra columns do no harm. Null texts are empty; null ids are packed like
    others; repeated rows are packed once each; an empty table gives no row. Ranks within a length come from counts by
    task, so a length that a third of all pieces share is no hot key.
    """
    spark = docs.sparkSession
    cut = written(pieces(docs, tokenizer_path, window, id_col))
    by_task = cut.groupBy("part", "length").agg(F.count("*").alias("n"))
    before = W.partitionBy("length").orderBy("part").rowsBetween(W.unboundedPreceding, -1)
    by_task = by_task.select("part", "length", "n", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("before"))
    by_task = written(by_task)
    histogram = {r["length"]: r["n"] for r in by_task.groupBy("length").agg(F.sum("n").alias("n")).collect()}  # <= window rows
    made = plan(histogram, window)
    ranges = spark.createDataFrame(made.rows or [(0, 0, 0, 0, 0)], "length long, first_rank long, end_rank long, first_sequence long, offset long")
    # bounded by the combinations enumerated and the window, whatever the input's size
    ranked = cut.join(by_task.select("part", "length", "before"), ["part", "length"]).withColumn("rank", F.col("before") + F.col("local_rank"))
    by_length = ranges.groupBy("length").agg(F.sort_array(F.collect_list(F.struct("first_rank", "end_rank", "first_sequence", "offset"))).alias("places"))
    # the first range whose end lies beyond the rank, by halving
    ranked = ranked.join(F.broadcast(by_length), "length")
    found = ranked.select("*", F.expr("element_at(places, greatest(1, aggregate(sequence(1, cast(ceil(log2(size(places) + 1)) as int)), named_struct('lo', 1, 'hi', size(places)), (s, _) -> if(s.lo >= s.hi, s, if(places[(s.lo + s.hi) div 2 - 1].end_rank > rank, named_struct('lo', s.lo, 'hi', cast((s.lo + s.hi) div 2 as int)), named_struct('lo', cast((s.lo + s.hi) div 2 as int) + 1, 'hi', s.hi))), s -> s.lo)))").alias("place"))
    return found.select(
        id_col, "start", "length", "ids_crc32", "doc_tokens",
        (F.col("place.first_sequence") + F.col("rank") - F.col("place.first_rank")).alias("sequence_id"),
        F.col("place.offset").alias("offset"),
    )


def op1_nnls_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from pathviews import _tokenizer_assets

    return pack(documents(spark, sf_dir, "doc_id", "text"), _tokenizer_assets.path("word_bpe_49k.json"))
