"""Repeated passages by paragraph MinHash banding.

A text is cut into paragraphs at content-defined points: where the hash of a word pair is the least within ``RADIUS`` words
on both sides. Line ends play no part, so verse, lists and long lines have paragraphs alike, of five words or more. Such
points move with the words around them, so a passage pasted anywhere is cut alike in every text. Each paragraph's five-word shingles give a MinHash signature whose
bands are tuned for recall at the similarity wanted. Paragraphs that collide in a band are verified by exact Jaccard
similarity of their shingles, verified pairs are clustered by connected components, and all occurrences of a cluster but
the first are marked. Runs of neighbouring marked paragraphs with enough words are removed.

Equal paragraphs are one row with a count before any band is made, so a passage that a third of all documents share costs
one row in the banding.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from pathviews.llm.common import byte_passes, components, documents, extended, mixed, prefix_sums, signed, span_hashes, tiled, written
from pathviews.llm.line_dedup import _BLANK, _FOLD, _keyed
from pathviews.llm.suffix_dedup import sliding_least

SHINGLE = 5
SIMILARITY = 0.8
RECALL = 0.98
RADIUS = 5
#: A run of marked paragraphs is removed if it has so many words.
RUN_WORDS = 14
STEP = np.uint64(0x9E3779B97F4A7C15)


def tuned_bands(similarity: float = SIMILARITY, recall: float = RECALL, most: int = 64) -> tuple[int, int]:
    """(bands, rows): the fewest bands of two rows or more, and then the most rows, whose recall at the similarity suffices.

    The chance that a pair at similarity s meets in a band is 1 - (1 - s^rows)^bands.
    """
    for bands in range(1, most):
        fit = [rows for rows in range(2, 9) if 1 - (1 - similarity**rows) ** bands >= recall]
        if fit:
            return bands, max(fit)
    raise ValueError("no banding reaches that recall")


def word_runs(data: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, ...]:
    """(word starts, word ends, word hashes, document of each word, whether a document begins with it) of folded texts."""
    folded = _FOLD[data]
    edge = np.zeros(len(data) + 1, bool)
    edge[bounds] = True
    solid = ~_BLANK[data] & (data != 10)
    before = np.concatenate(([False], solid[:-1])) if len(data) else solid
    begin = np.flatnonzero(solid & (~before | edge[:-1]))
    stops = np.flatnonzero(np.append(~solid, True) | edge)
    end = stops[np.searchsorted(stops, begin, "right")] if len(begin) else begin
    hashes = span_hashes(prefix_sums(folded), begin, end)
    doc = np.searchsorted(bounds, begin, "right") - 1
    fresh = np.ones(len(begin), bool)
    fresh[1:] = doc[1:] != doc[:-1]
    return begin, end, hashes, doc, fresh


def cut_points(hashes: np.ndarray, doc: np.ndarray, fresh: np.ndarray, radius: int = RADIUS) -> np.ndarray:
    """Where paragraphs begin: with a document and at local minima of the hashes of word pairs."""
    starts = fresh.copy()
    if len(hashes) < 2:
        return starts
    pair = mixed(hashes * np.uint64(3) + np.concatenate((hashes[1:], hashes[:1])))
    most = np.uint64(np.iinfo(np.uint64).max)
    wall = np.flatnonzero(np.concatenate(([True], doc[1:] != doc[:-1])))
    # documents stand apart by more than the radius, so none sees another
    shift = np.repeat(np.arange(len(wall)), np.diff(np.append(wall, len(doc)))) * radius
    padded = np.full(len(pair) + (len(wall) + 1) * radius, most, np.uint64)
    at = np.arange(len(pair)) + shift + radius
    padded[at] = pair
    low = sliding_least(padded, radius)
    left, right = low[at - radius], low[at + 1]
    inner = np.ones(len(pair), bool)
    inner[:-1] = doc[1:] == doc[:-1]
    inner[-1] = False
    starts |= inner & (pair < left) & (pair <= right)
    return starts


def paragraphs(docs: DataFrame, key: list[str], bands: int, rows: int) -> DataFrame:
    """One row per paragraph of five words or more: key columns, number, first and end byte, words, hash, band keys."""
    schema = extended(docs.select(*key), "number int, start int, stop int, words int, unit long, " + ", ".join(f"b{i} long" for i in range(bands)))
    rng = np.random.default_rng(20_250_309)
    factors = rng.integers(1, 2**62, bands * rows).astype(np.uint64) * np.uint64(2) + np.uint64(1)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row, _, data, bounds in byte_passes(batch.column("text")):
                begin, end, hashes, doc, fresh = word_runs(data, bounds)
                if not len(begin):
                    continue
                first = np.flatnonzero(cut_points(hashes, doc, fresh))
                count = np.diff(np.append(first, len(begin)))
                order = np.arange(len(begin)) - np.repeat(first, count)
                unit = mixed(np.add.reduceat(mixed(hashes + order.astype(np.uint64) * STEP), first))
                # a shingle for each word that has four more in its paragraph
                long = np.zeros(len(begin) + SHINGLE, np.uint64)
                long[: len(begin)] = hashes
                shingle = np.zeros(len(begin), np.uint64)
                for i in range(SHINGLE):
                    shingle = shingle * STEP + long[i : i + len(begin)]
                shingle = mixed(shingle)
                full = np.repeat(count, count) - order >= SHINGLE
                keep = np.flatnonzero(count >= SHINGLE)
                if not len(keep):
                    continue
                kept = shingle[full]
                at = np.concatenate(([0], np.cumsum(count[keep] - SHINGLE + 1)[:-1]))
                keys = []
                for b in range(bands):
                    joint = np.full(len(keep), np.uint64(b + 1))
                    for r in range(rows):
                        h = kept * factors[b * rows + r]
                        joint = mixed(joint * STEP + np.minimum.reduceat(h ^ (h >> np.uint64(31)), at))
                    keys.append(signed(joint))
                owner = doc[first]
                base = np.flatnonzero(np.concatenate(([True], owner[1:] != owner[:-1])))
                number = np.arange(len(first)) - np.repeat(base, np.diff(np.append(base, len(first))))
                last = np.append(first[1:], len(begin)) - 1
                taken = pa.array(owner[keep] + row)
                columns = [batch.column(c).take(taken) for c in key]
                ints = [number[keep], begin[first[keep]] - bounds[owner[keep]], end[last[keep]] - bounds[owner[keep]], count[keep]]
                columns += [pa.array(x.astype(np.int32)) for x in ints] + [signed(unit[keep]), *keys]
                yield pa.RecordBatch.from_arrays(columns, names=schema.fieldNames())

    return docs.select(*key, "text").mapInArrow(work, schema)


#: Paragraphs in one tile of a band's bucket; a larger bucket is compared tile against tile.
TILE_ROWS = 4096


def spanning_links(sets: list[np.ndarray], similarity: float) -> list[tuple[int, int]]:
    """Pairs (i, j) of sets at the Jaccard similarity that span the groups such pairs form; all pairs are looked at."""
    sizes = np.array([len(s) for s in sets])
    flat = np.concatenate(sets)
    _, code = np.unique(flat, return_inverse=True)
    owner = np.repeat(np.arange(len(sets)), sizes)
    order = np.argsort(code, kind="stable")
    heads = np.searchsorted(code[order], np.arange(code.max() + 2))
    members, starts = owner[order], np.concatenate(([0], np.cumsum(sizes)))
    root = np.arange(len(sets))
    links = []
    for i in range(len(sets) - 1):
        codes = code[starts[i] : starts[i + 1]]
        common = np.bincount(np.concatenate([members[heads[c] : heads[c + 1]] for c in codes]), minlength=len(sets))
        near = np.flatnonzero(common >= similarity * (sizes + sizes[i] - common))
        for j in near[near > i]:
            if root[i] != root[j]:
                links.append((i, int(j)))
                root[root == root[j]] = root[i]
    return links


def bucket_links(met: DataFrame, similarity: float) -> DataFrame:
    """Links (a, b) that span the similar paragraphs of each bucket. ``met``: band, unit, s; whole bands in one task, in order."""

    def linked(units: list[int], sets: list[np.ndarray], found: list[tuple[int, int]]) -> None:
        if len(units) == 2:
            one, two = set(sets[0].tolist()), set(sets[1].tolist())
            common = len(one & two)
            if common >= similarity * (len(one) + len(two) - common):
                found.append((units[0], units[1]))
        elif len(units) > 2:
            found += [(units[i], units[j]) for i, j in spanning_links(sets, similarity)]

    def work(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        units: list[int] = []
        sets: list[np.ndarray] = []
        now = None
        for batch in batches:
            found: list[tuple[int, int]] = []
            for band, unit, s in zip(batch.band.tolist(), batch.unit.tolist(), batch.s, strict=True):
                if band != now:
                    linked(units, sets, found)
                    units, sets, now = [], [], band
                units.append(unit)
                sets.append(s)
            yield pd.DataFrame(found, columns=["a", "b"], dtype="int64")
        found = []
        linked(units, sets, found)
        yield pd.DataFrame(found, columns=["a", "b"], dtype="int64")

    return met.repartition("band").sortWithinPartitions("band").select("band", "unit", "s").mapInPandas(work, "a long, b long")


def similar_units(units: DataFrame, docs: DataFrame, key: list[str], bands: int, similarity: float) -> DataFrame:
    """Links (a, b) of different paragraphs verified by exact Jaccard similarity of their shingles.

    Every colliding pair is looked at, in buckets or tiles of bounded size, each in one task, which returns links that
    span its groups rather than all pairs.
    """
    kinds = units.groupBy("unit").agg(*[F.min(f"b{i}").alias(f"b{i}") for i in range(bands)])
    keyed = kinds.select("unit", F.explode(F.array(*[f"b{i}" for i in range(bands)])).alias("band"))
    met = written(keyed.withColumn("n", F.count("*").over(W.partitionBy("band"))).where("n > 1"))
    wanted = met.select("unit").distinct()
    place = units.select("unit", *key, "start", "stop").join(wanted, "unit").groupBy("unit").agg(F.min(F.struct(*key, "start", "stop")).alias("at"))
    place = place.select("unit", "at.*").groupBy(*key).agg(F.collect_list(F.struct("unit", "start", "stop")).alias("cuts"))
    rows = docs.select(*key, "text").join(place, key).select(F.encode("text", "UTF-8").alias("raw"), F.explode("cuts").alias("c"))
    body = F.decode(F.expr("substring(raw, c.start + 1, c.stop - c.start)"), "UTF-8")
    upper = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
    words = F.split(F.translate(body, upper + "123456789", upper.lower() + "0" * 9), r"[\x20\x09-\x0D]+")
    shingles = F.array_distinct(F.expr(f"transform(sequence(1, greatest(1, size(w) - {SHINGLE - 1})), i -> xxhash64(array_join(slice(w, i, {SHINGLE}), ' ')))"))
    sets = written(rows.select("c.unit", words.alias("w")).select("unit", shingles.alias("s")).dropDuplicates(["unit"]))
    return bucket_links(tiled(met, "band", "unit", TILE_ROWS).join(sets, "unit"), similarity)


def repeated_paragraphs(docs: DataFrame, key: list[str], similarity: float = SIMILARITY, recall: float = RECALL) -> DataFrame:
    """One row per occurrence of a paragraph whose cluster has several: key columns, number, start, stop, words, kept."""
    bands, rows = tuned_bands(similarity, recall)
    units = written(paragraphs(docs, key, bands, rows))
    pairs = similar_units(units, docs, key, bands, similarity)
    group = components(pairs, "a", "b")
    counted = units.groupBy("unit").agg(F.count("*").alias("n"), F.min(F.struct(*key, "number")).alias("first"))
    rooted = counted.join(group.select(F.col("node").alias("unit"), "component"), "unit", "left").where("n > 1 or component is not null")
    rooted = written(rooted.select("unit", F.coalesce("component", "unit").alias("root"), "first"))
    kept = rooted.groupBy("root").agg(F.min("first").alias("kept_at"))
    marks = rooted.select("unit", "root").join(kept, "root").select("unit", "kept_at")
    found = units.select(*key, "number", "start", "stop", "words", "unit").join(marks, "unit")
    return found.select(*key, "number", "start", "stop", "words", (F.struct(*key, "number") == F.col("kept_at")).alias("kept"))


def runs_of(marks: list[dict], least_words: int = RUN_WORDS) -> list[tuple[int, int, bool]]:
    """(first byte, end byte, removable) of the maximal runs of neighbouring marked paragraphs with enough words.

    A run holds paragraphs of one kind: all first occurrences, which stay, or none, which go.
    """
    runs, held = [], []
    for m in [*sorted(marks, key=lambda m: m["number"]), None]:
        if held and (m is None or m["number"] != held[-1]["number"] + 1 or m["kept"] != held[-1]["kept"]):
            if sum(h["words"] for h in held) >= least_words:
                runs.append((held[0]["start"], held[-1]["stop"], not held[0]["kept"]))
            held = []
        if m is not None:
            held.append(m)
    return runs


def drop_repeated_paragraphs(docs: DataFrame, id_col: str = "doc_id", similarity: float = SIMILARITY, recall: float = RECALL) -> DataFrame:
    """One row per document: id, ``text`` without the repeated passages, n_repeated and n_removed (runs), removed bytes.

    The first occurrence of a passage in (id, text hash, place) order stays, counted in n_repeated alone. Null texts read
    as empty and stay null; texts of fewer than five words have no paragraph. Repeated rows are treated alike. Very long
    texts are worked on whole, one at a time.
    """
    keyed = _keyed(docs, id_col)
    found = repeated_paragraphs(keyed, ["key_id", "key_text"], similarity, recall)
    marks = found.groupBy("key_id", "key_text").agg(F.collect_set(F.struct("number", "start", "stop", "words", "kept")).alias("marks"))
    rows = docs.select(F.col(id_col).alias("id"), "text", F.coalesce(id_col, F.lit(-(2**63))).alias("key_id"), F.xxhash64("text").alias("key_text"))
    joined = rows.join(marks, ["key_id", "key_text"], "left").select("id", "text", "marks")
    schema = extended(docs.select(id_col), "text string, n_repeated long, n_removed long, removed_bytes long")

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kinds = (pa.string(), pa.int64(), pa.int64(), pa.int64())
        for batch in batches:
            out: list[tuple] = []
            for text, marks in zip(batch.column("text"), batch.column("marks"), strict=True):
                whole, runs = text.as_py(), runs_of(marks.as_py() or [])
                gone = [(a, b) for a, b, removable in runs if removable]
                if gone:
                    raw = whole.encode("utf-8", "surrogatepass")
                    cuts = [0, *(x for g in gone for x in g), len(raw)]
                    whole = b"".join(raw[a:b] for a, b in zip(cuts[::2], cuts[1::2], strict=True)).decode("utf-8", "surrogatepass")
                out.append((whole, len(runs), len(gone), sum(b - a for a, b in gone)))
            columns = list(zip(*out, strict=True)) if out else [[] for _ in kinds]
            yield pa.RecordBatch.from_arrays([batch.column("id"), *(pa.array(c, k) for c, k in zip(columns, kinds, strict=True))], names=[id_col, "text", "n_repeated", "n_removed", "removed_bytes"])

    return joined.mapInArrow(work, schema)


def op3_paragraph_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    result = drop_repeated_paragraphs(documents(spark, sf_dir, "doc_id", "text"))
    return result.select("doc_id", "n_repeated", "n_removed", "removed_bytes", F.sha2(F.coalesce("text", F.lit("")), 256).alias("text_sha256"))


def brute_force(texts: dict[int, str | None], similarity: float = SIMILARITY) -> dict[int, tuple[int, int]]:
    """(repeated, removed) runs by comparing all paragraphs with all (small fixtures)."""
    units = []
    for d, text in sorted(texts.items()):
        data = np.frombuffer((text or "").encode(), np.uint8)
        begin, end, hashes, doc, fresh = word_runs(data, np.array([0, len(data)]))
        if not len(begin):
            continue
        first = np.flatnonzero(cut_points(hashes, doc, fresh))
        for k, (a, b) in enumerate(zip(first, [*first[1:], len(begin)], strict=True)):
            words = _FOLD[data[begin[a] : end[b - 1]]].tobytes().split()
            if len(words) >= SHINGLE:
                units.append((d, k, int(begin[a]), int(end[b - 1]), len(words), {tuple(words[i : i + SHINGLE]) for i in range(len(words) - SHINGLE + 1)}, tuple(words)))
    root = list(range(len(units)))

    def find(i: int) -> int:
        while root[i] != i:
            i = root[i]
        return i

    by_shingle: dict[tuple, list[int]] = {}
    for i, u in enumerate(units):
        for j in {j for s in u[5] for j in by_shingle.get(s, ())}:
            common = len(u[5] & units[j][5])
            if u[6] == units[j][6] or common >= similarity * (len(u[5]) + len(units[j][5]) - common):
                root[max(find(i), find(j))] = min(find(i), find(j))
        for s in u[5]:
            by_shingle.setdefault(s, []).append(i)
    sizes: dict[int, int] = {}
    for i in range(len(units)):
        sizes[find(i)] = sizes.get(find(i), 0) + 1
    marks: dict[int, list[dict]] = {d: [] for d in texts}
    for i, u in enumerate(units):
        if sizes[find(i)] > 1:
            marks[u[0]].append({"number": u[1], "start": u[2], "stop": u[3], "words": u[4], "kept": find(i) == i})
    return {d: (len(runs_of(m)), sum(r[2] for r in runs_of(m))) for d, m in marks.items()}
