"""SimHash near-duplicates by anchor-point covering.

The 64 fingerprint bits are cut into fields of 23, 23, 15 and 3 bits. Each field has a perfect code (binary Golay,
Golay, Hamming, repetition), so the product of the four is a covering code of radius 3 + 3 + 1 + 1 = 8: every
fingerprint has exactly one anchor for each field within that field's radius. Two fingerprints at distance <= t have a
point between them at distance <= ceil(t/2) from both, and that point's anchor is within radius + ceil(t/2) of both.
So a fingerprint is replicated to the anchors of all points within ceil(t/2) of it (18 or 19 replicas for t = 2, where
replicating one side alone to radius + t needs 191), and pairs are compared anchor by anchor. No pair is missed.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import cache

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pathviews.llm.common import bit_counts, components, documents, extended, free_name, mixed, remembered, signed, written

SHINGLE_WORDS = 3
SEED = 42
DISTANCE = 2
#: (bits, generator polynomial) of the cyclic perfect codes; the last field is the repetition code of 3 bits.
FIELDS = ((23, 0b110001110101), (23, 0b110001110101), (15, 0b10011), (3, 0b111))


def shingle_hashes(text: str | None, words: int = SHINGLE_WORDS, seed: int = SEED) -> np.ndarray:
    """The hashes of a text's shingles, repeats included; fewer words are one shingle, none has none."""
    tokens = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not tokens:
        return np.zeros(0, np.uint64)
    digest = xxhash.xxh64_intdigest
    if len(tokens) < words:
        return np.array([digest(b" ".join(tokens), seed)], np.uint64)
    return np.array([digest(b" ".join(x), seed) for x in zip(*(tokens[i:] for i in range(words)), strict=False)], np.uint64)


def majority(hashes: np.ndarray) -> int:
    """A bit is 1 if set in over half the hashes; no hash gives 0."""
    if not len(hashes):
        return 0
    bits = np.zeros(64, np.int64)
    for i in range(0, len(hashes), 1 << 16):
        bits += bit_counts(hashes[i : i + (1 << 16)], np.array([0]))[0]
    return int(np.packbits(bits * 2 > len(hashes), bitorder="little").view("<u8")[0])


def fingerprint(text: str | None, words: int = SHINGLE_WORDS, seed: int = SEED) -> int:
    """Majority-bit fingerprint of one text; no word gives 0."""
    return majority(shingle_hashes(text, words, seed))


def fingerprints(docs: DataFrame, text: str = "text", words: int = SHINGLE_WORDS) -> DataFrame:
    """``docs`` without its text, with ``fp`` (the fingerprint's 64 bits as a long). Null text reads as empty.

    Only the text column is worked on; other columns pass through, whatever their names.
    """
    keep = [c for c in docs.columns if c != text]
    schema = extended(docs.select(*keep), "fp long")

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        remembered("fingerprints")
        for batch in batches:
            fps = np.fromiter((fingerprint(t.as_py(), words) for t in batch.column(text)), np.uint64, batch.num_rows)
            columns = [batch.column(c) for c in keep]
            yield pa.RecordBatch.from_arrays([*columns, pa.array(fps.view(np.int64))], names=[*keep, "fp"])

    return docs.mapInArrow(work, schema)


@cache
def coset_leaders(bits: int, generator: int) -> np.ndarray:
    """For each syndrome of a perfect cyclic code, the one error pattern of least weight."""
    degree = generator.bit_length() - 1
    leaders = np.full(1 << degree, -1, np.int64)
    weight, left = 0, 1 << degree
    layer = [0]
    while left:
        for e in layer:
            s = syndrome(np.array([e], np.int64), bits, generator)[0]
            if leaders[s] < 0:
                leaders[s] = e
                left -= 1
        weight += 1
        layer = [e | 1 << i for e in layer for i in range(e.bit_length(), bits)]
    return leaders


def syndrome(x: np.ndarray, bits: int, generator: int) -> np.ndarray:
    """Remainder of each word, as a polynomial over two elements, by the generator."""
    degree = generator.bit_length() - 1
    x = x.copy()
    for i in range(bits - 1, degree - 1, -1):
        x ^= ((x >> i) & 1) * (generator << (i - degree))
    return x


@cache
def syndrome_table(bits: int, generator: int) -> tuple[np.ndarray, np.ndarray]:
    """Remainders of the low and of the high half of a word; a word's is the xor of both."""
    half = bits // 2
    return (
        syndrome(np.arange(1 << half, dtype=np.int64), bits, generator),
        syndrome(np.arange(1 << (bits - half), dtype=np.int64) << half, bits, generator),
    )


@cache
def offsets(bits: int, generator: int, flips: int) -> list[tuple[np.ndarray, np.ndarray]]:
    """For 0 .. flips flipped bits: (starts, values) by syndrome of what leads from a word to the codewords of the points
    that many bits away and no fewer. As the code is linear, the syndrome alone decides."""
    leaders = coset_leaders(bits, generator)
    found: list[tuple[np.ndarray, np.ndarray]] = []
    patterns = [[]]
    known = None
    for f in range(flips + 1):
        flipped = np.array([sum(1 << i for i in p) for p in patterns], np.int64)
        every = np.arange(len(leaders))[:, None]
        reached = flipped[None, :] ^ leaders[every ^ syndrome(flipped, bits, generator)[None, :]]
        joint = np.unique((every << bits | reached).ravel())
        new = joint if known is None else np.setdiff1d(joint, known, assume_unique=True)
        known = joint if known is None else np.union1d(known, new)
        found.append((np.searchsorted(new >> bits, np.arange(len(leaders) + 1)), new & ((1 << bits) - 1)))
        patterns = [p + [i] for p in patterns for i in range(p[-1] + 1 if p else 0, bits)]
    return found


def anchors(fps: np.ndarray, flips: int, fields: tuple[tuple[int, int], ...] = FIELDS) -> tuple[np.ndarray, np.ndarray]:
    """(row, anchor) for the distinct anchors of all points within ``flips`` bits of each fingerprint, of the fields' bits."""
    fps = fps.astype(np.uint64)
    rows, keys, used = np.arange(len(fps)), np.zeros(len(fps), np.uint64), np.zeros(len(fps), np.int64)
    shift = 0
    for bits, generator in fields:
        word = ((fps >> np.uint64(shift)) & np.uint64((1 << bits) - 1)).astype(np.int64)
        low, high = syndrome_table(bits, generator)
        state = low[word & ((1 << bits // 2) - 1)] ^ high[word >> (bits // 2)]
        parts = []
        for f, (starts, values) in enumerate(offsets(bits, generator, flips)):
            some = np.flatnonzero(used + f <= flips)
            first = starts[state[rows[some]]]
            size = starts[state[rows[some]] + 1] - first
            owner = np.repeat(some, size)
            at = np.arange(len(owner)) + np.repeat(first - np.concatenate(([0], np.cumsum(size)[:-1])), size)
            code = (word[rows[owner]] ^ values[at]).astype(np.uint64) << np.uint64(shift)
            parts.append((rows[owner], keys[owner] | code, used[owner] + f))
        rows, keys, used = (np.concatenate(x) for x in zip(*parts, strict=True))
        shift += bits
    return rows, keys


def near_pairs(fps: DataFrame, distance: int = DISTANCE, fields: tuple[tuple[int, int], ...] = FIELDS) -> DataFrame:
    """Pairs (a, b), a < b, of distinct fingerprints in the column ``fp`` at ``distance`` bits or fewer, each once.

    A join on the anchor; a hot anchor's bucket is split by adaptive execution, and copies were merged before. Bits beyond
    the fields' tell tables apart, whose fingerprints do not meet.
    """
    flips = (distance + 1) // 2
    width = sum(bits for bits, _ in fields)

    def replicate(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            values = batch.column("fp").to_numpy(zero_copy_only=False)
            for i in range(0, len(values), 4096):
                part = values[i : i + 4096]
                words = part.astype(np.int64, copy=False).view(np.uint64)
                rows, keys = anchors(words, flips, fields)
                if width < 64:
                    keys |= (words >> np.uint64(width) << np.uint64(width))[rows]
                yield pa.RecordBatch.from_arrays([pa.array(keys.view(np.int64)), pa.array(part[rows])], names=["anchor", "fp"])

    replicas = fps.select("fp").where("fp is not null").distinct().mapInArrow(replicate, "anchor long, fp long")
    left, right = replicas.select("anchor", F.col("fp").alias("a")), replicas.select("anchor", F.col("fp").alias("b"))
    return left.join(right, "anchor").where(f"a < b and bit_count(a ^ b) <= {int(distance)}").select("a", "b").distinct()


def near_groups(docs: DataFrame, id_col: str = "doc_id", text: str = "text", distance: int = DISTANCE, words: int = SHINGLE_WORDS) -> DataFrame:
    """One row per document: its id, ``fp`` and ``component_id``, the smallest id that links of ``distance`` bits reach.

    Equal fingerprints link at distance 0, the zero fingerprint of wordless and null texts like any other. A null id
    takes part in no minimum; a component with null ids only has a null component_id. Repeated rows come back repeated.
    An empty table gives an empty result.
    """
    each = written(fingerprints(docs.select(id_col, text), text, words))
    pairs = written(near_pairs(each, distance))
    group = components(pairs, "a", "b")
    # a fingerprint with no link is its own group
    least = each.groupBy("fp").agg(F.min(id_col).alias("least")).join(group.withColumnRenamed("node", "fp"), "fp", "left")
    least = least.select("fp", "least", F.coalesce("component", "fp").alias("root"))
    roots = least.groupBy("root").agg(F.min("least").alias("component_id"))
    return each.join(least.join(roots, "root").select("fp", "component_id"), "fp").select(id_col, "fp", "component_id")


def op6_simhash_groups(spark: SparkSession, sf_dir: str) -> DataFrame:
    groups = near_groups(documents(spark, sf_dir, "doc_id", "text"))
    return groups.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


#: Where documents are dropped as near copies: words in a shingle; tables, each of 48 bits of a fingerprint of its own, in
#: one of which copies differ in so many bits; and bits of all 64 a table in which they differ at most, which is
#: the angle of a Jaccard similarity of 0.8.
COPY_WORDS = 5
COPY_TABLES = 3
COPY_FIELDS = ((23, 0b110001110101), (23, 0b110001110101), (1, 1), (1, 1))
COPY_DISTANCE = 4
COPY_APART = 29
_SALTS = np.random.default_rng(20_250_817).integers(0, 2**63, COPY_TABLES, dtype=np.int64).astype(np.uint64)
WIDE = [f"f{t}" for t in range(COPY_TABLES)]


def wide_fingerprint(text: str | None, words: int = COPY_WORDS) -> list[int]:
    """A fingerprint for each table, of the same shingles under hashes of their own."""
    hashes = shingle_hashes(text, words)
    return [majority(mixed(hashes ^ salt)) for salt in _SALTS]


def wide_fingerprints(docs: DataFrame, keep: list[str], text: str = "text", words: int = COPY_WORDS) -> DataFrame:
    """The columns ``keep`` and the fingerprints ``WIDE``, which must not be among them. Null text reads as empty."""
    schema = extended(docs.select(*keep), ", ".join(f"{f} long" for f in WIDE))

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        remembered("fingerprints")
        for batch in batches:
            fps = np.array([wide_fingerprint(t.as_py(), words) for t in batch.column(text)], np.uint64).reshape(-1, COPY_TABLES)
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in keep), *map(signed, np.ascontiguousarray(fps.T))], names=schema.fieldNames())

    return docs.select(*dict.fromkeys([*keep, text])).mapInArrow(work, schema)


def copy_groups(kinds: DataFrame) -> DataFrame:
    """(kind, root) for the rows of ``kinds`` (kind, the fingerprints ``WIDE``, all distinct) that are near copies of others.

    In each table the kinds with one word of 48 bits follow the least of them; words within ``COPY_DISTANCE`` bits, found
    by anchors, link those two if their whole fingerprints are near enough. So a word that thousands share has one row.
    """
    mask = (1 << 48) - 1
    word = lambda t: F.col(f"f{t}").bitwiseAND(mask).bitwiseOR(t << 48)
    words = kinds.select("kind", *WIDE, F.explode(F.array(*map(word, range(COPY_TABLES)))).alias("fp"))
    first = written(words.groupBy("fp").agg(F.min(F.struct("kind", *WIDE)).alias("first")).select("fp", "first.*"))
    near = near_pairs(first, COPY_DISTANCE, COPY_FIELDS)
    side = lambda x: first.select(F.col("fp").alias(x), F.col("kind").alias(f"kind_{x}"), *(F.col(f).alias(f"{f}_{x}") for f in WIDE))
    apart = " + ".join(f"bit_count({f}_a ^ {f}_b)" for f in WIDE)
    links = near.join(side("a"), "a").join(side("b"), "b").where(f"{apart} <= {COPY_APART}").select("kind_a", "kind_b")
    same = words.select("fp", "kind").join(first.select("fp", F.col("kind").alias("kind_b")), "fp").where("kind <> kind_b").select(F.col("kind").alias("kind_a"), "kind_b")
    return components(links.unionByName(same), "kind_a", "kind_b").select(F.col("node").alias("kind"), F.col("component").alias("root"))


def keep_one(docs: DataFrame, words: int = COPY_WORDS) -> DataFrame:
    """The documents without near copies: of each group the row with the smallest id stays, with all its columns.

    A null id is never dropped. Rows that share an id are told apart by their text: those in different groups stay, and of
    those in one group the one with the least text hash; of rows with one id and one text a single one stays.
    """
    own = free_name("own_text", [*docs.columns, *WIDE])
    rows = docs.where("doc_id is not null").withColumn(own, F.xxhash64("text"))
    each = written(wide_fingerprints(rows, ["doc_id", own], "text", words).withColumn("kind", F.xxhash64(*WIDE)))
    kinds = written(each.groupBy("kind").agg(*[F.min(f).alias(f) for f in WIDE], F.min(F.struct("doc_id", own)).alias("first")))
    groups = copy_groups(kinds.select("kind", *WIDE))
    rooted = kinds.join(groups, "kind", "left").select(F.coalesce("root", "kind").alias("root"), "first")
    kept = rooted.groupBy("root").agg(F.min("first").alias("first")).select(F.col("first.doc_id").alias("keep_id"), F.col(f"first.{own}").alias("keep_own"))
    left = rows.join(kept, (F.col("doc_id") == F.col("keep_id")) & (F.col(own) == F.col("keep_own")), "left_semi")
    return left.dropDuplicates(["doc_id", own]).select(*docs.columns).unionByName(docs.where("doc_id is null"))
