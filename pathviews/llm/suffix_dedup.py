"""Exact removal of long repeated byte strings by threshold-bounded interval expansion.

A string counts as repeated if its ``least`` bytes also start elsewhere. The work is dealt out so that equal strings of
that length always meet, and no position is looked at twice:

1. In each document every window of ``least`` bytes has an anchor, the leftmost gram of ``GRAM`` bytes with the smallest
   hash in it. Equal windows have equal anchors at equal offsets. The windows with one anchor are a run of starts, and the
   bytes under them a segment of less than two windows.
2. Segments are grouped by their anchor's hash. Equal segments are merged with their count, before and after the
   shuffle, so copies cost one row. An anchor hash that occurs once is dropped: its windows are unique.
3. The distinct segments of many groups, whole groups at a time, make one text. Its Burrows-Wheeler transform is
   searched breadth-first by backward extension: an interval of rows that share a prefix of value l is extended by
   every byte to intervals of value l + 1, and each new right end is a common prefix whose value is thereby known.
   Values come in increasing order and the search stops at the minimum length. The rows between two ends then share
   their first ``least`` bytes; together with the counts of merged segments this says which starts are repeated.
4. A group with more text than one task should hold is dealt anew first: windows that need more left context than half
   of what is left, and those that need less, go to groups whose key includes the context all of them have. Halving
   ends at single windows, whose key is their whole content.
5. Covered bytes are the union of the repeated starts' windows, per document.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pathviews.llm.common import byte_passes, documents, extended, gram_hashes, prefix_sums, signed, written

LEAST = 400
GRAM = 128
#: Bytes of distinct segments in one group above which it is dealt anew, and bytes of one text to transform.
GROUP_BYTES = 1 << 19
TEXT_BYTES = 1 << 18
#: A document's bytes are looked at in runs of so many starts; its positions in a run take the low bits of a packed word.
RUN = 1 << 22
POSITION_BITS = np.uint64(23)


def sliding_least(x: np.ndarray, width: int) -> np.ndarray:
    """Minimum of every ``width`` consecutive values, in three passes whatever the width."""
    n = len(x) - width + 1
    blocks = -(-len(x) // width)
    padded = np.full(blocks * width, np.iinfo(np.uint64).max, np.uint64)
    padded[: len(x)] = x
    square = padded.reshape(blocks, width)
    ahead = np.minimum.accumulate(square, axis=1).ravel()
    behind = np.minimum.accumulate(square[:, ::-1], axis=1)[:, ::-1].ravel()
    return np.minimum(behind[:n], ahead[width - 1 : width - 1 + n])


def anchored_runs(data: np.ndarray, least: int = LEAST, gram: int = GRAM) -> Iterator[tuple[np.ndarray, ...]]:
    """(anchor hash, anchor position, first start, end start) of the runs of windows of one document's bytes."""
    for begin in range(0, max(0, len(data) - least + 1), RUN):
        part = data[begin : begin + RUN + least - 1]
        sums = prefix_sums(part)
        hashes = gram_hashes(sums, gram)
        packed = (hashes >> POSITION_BITS << POSITION_BITS) | np.arange(len(hashes), dtype=np.uint64)
        low = sliding_least(packed, least - gram + 1)
        first = np.flatnonzero(np.concatenate(([True], low[1:] != low[:-1])))
        anchor = (low[first] & np.uint64((1 << int(POSITION_BITS)) - 1)).astype(np.int64)
        end = np.append(first[1:], len(low))
        yield hashes[anchor], anchor + begin, first + begin, end + begin


def segments(docs: DataFrame, key: list[str], least: int) -> DataFrame:
    """One row per run of windows: the document's key columns, first and end start, anchor hash, the anchor's offset in
    the segment, and a hash of the segment's bytes. Texts shorter than ``least`` bytes have none."""
    schema = extended(docs.select(*key), "first int, stop int, anchor long, back int, same long")

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = [f.name for f in schema.fields]
        for batch in batches:
            for row, end, data, bounds in byte_passes(batch.column("text")):
                rows, out, same = [], [[], [], [], []], []
                for i in range(row, end):
                    text = data[bounds[i - row] : bounds[i - row + 1]]
                    if len(text) < least:
                        continue
                    raw = memoryview(text)
                    for hashes, anchor, first, stop in anchored_runs(text, least):
                        rows.append(np.full(len(first), i))
                        for c, x in zip(out, (first, stop, hashes.view(np.int64), anchor - first), strict=True):
                            c.append(x)
                        same += [xxhash.xxh3_64_intdigest(raw[a:b]) for a, b in zip(first.tolist(), (stop + (least - 1)).tolist(), strict=True)]
                if rows:
                    taken = pa.array(np.concatenate(rows))
                    first, stop, anchor, back = (np.concatenate(c) for c in out)
                    columns = [batch.column(c).take(taken) for c in key]
                    columns += [pa.array(first.astype(np.int32)), pa.array(stop.astype(np.int32)), pa.array(anchor), pa.array(back.astype(np.int32)), signed(np.array(same, np.uint64))]
                    yield pa.RecordBatch.from_arrays(columns, names=names)

    return docs.select(*key, "text").mapInArrow(work, schema)


def sorted_rows(text: np.ndarray, depth: int) -> np.ndarray:
    """Row order of all suffixes of ``text`` by their first ``depth`` symbols or more (a few symbols at once, then doubling)."""
    n = len(text)
    width = int(text.max()) + 2
    reach = max(1, int(62 / np.log2(width)))
    padded = np.concatenate((text + 1, np.zeros(reach, np.int64)))
    joint = np.zeros(n, np.int64)
    for i in range(reach):
        joint = joint * width + padded[i : i + n]
    while True:
        order = np.argsort(joint)
        ordered = joint[order]
        rank = np.empty(n, np.int64)
        rank[order] = np.cumsum(np.concatenate(([0], ordered[1:] != ordered[:-1])))
        if reach >= depth or rank[order[-1]] == n - 1:
            return order
        ahead = np.zeros(n, np.int64)
        if reach < n:
            ahead[: n - reach] = rank[reach:] + 1
        joint = rank * (n + 1) + ahead
        reach *= 2


def repeated_starts(bodies: list[bytes], runs: np.ndarray, counts: np.ndarray, least: int) -> list[np.ndarray]:
    """For each distinct segment, which of its first ``runs`` starts are repeated; ``counts``: how often it occurs."""
    sizes = np.array([len(b) for b in bodies])
    offsets = np.concatenate(([0], np.cumsum(sizes + 1)))
    # bytes become even ranks above the separators; each separator is a symbol of its own, the last the smallest
    text = np.empty(offsets[-1], np.int64)
    owner = np.repeat(np.arange(len(bodies)), sizes + 1)
    flat = np.frombuffer(b"".join(b + b"\0" for b in bodies), np.uint8)
    text[:] = flat.astype(np.int64) + len(bodies)
    text[offsets[1:] - 1] = np.arange(len(bodies) - 1, -1, -1)
    rows, ends = expanded_intervals(text, least, len(bodies))
    run = np.cumsum(ends) - 1
    within = rows - offsets[owner[rows]]
    real = within < runs[owner[rows]]
    weight = np.bincount(run[real], counts[owner[rows[real]]], minlength=run[-1] + 1)
    marks = np.zeros(len(text), bool)
    marks[rows[real]] = weight[run[real]] >= 2
    return [marks[o : o + r] for o, r in zip(offsets[:-1], runs, strict=True)]


#: Intervals up to this many rows are extended row by row; wider ones symbol by symbol, if together they have many rows.
NARROW = 64
WIDE_ROWS = 1 << 15


def expanded_intervals(text: np.ndarray, least: int, separators: int) -> tuple[np.ndarray, np.ndarray]:
    """(rows, ends): suffix rows, and for each row whether its common prefix with the row before is under ``least``.

    Breadth-first backward extension over the Burrows-Wheeler transform of ``text``. Symbols below ``separators`` occur
    once each and are extended by nothing, so no common prefix crosses one. An end is found once, at the value of its
    common prefix, and only intervals with a new end are extended further.
    """
    n = len(text)
    rows = sorted_rows(text, least + 1)
    before = text[rows - 1]  # the transform
    ends = np.zeros(n + 1, bool)
    ends[: separators + 1] = True
    ends[n] = True
    order = np.argsort(before, kind="stable")
    step = np.empty(n, np.int64)  # from a row to that of the suffix one symbol longer
    step[order] = np.arange(n)
    ordered = before[order]
    cut = np.searchsorted(ordered, separators)
    symbols, first = np.unique(ordered[cut:], return_index=True)
    first = np.concatenate((first + cut, [n]))
    low, high = np.array([0]), np.array([n])
    for _ in range(least):
        if not len(low):
            break
        new_low, new_high = [], []
        wide = high - low > NARROW
        if (high - low)[wide].sum() < WIDE_ROWS:
            wide[:] = False
        for k in range(len(symbols) if wide.any() else 0):
            own = order[first[k] : first[k + 1]]
            a, b = np.searchsorted(own, low[wide]), np.searchsorted(own, high[wide])
            some = b > a
            new_low.append(first[k] + a[some])
            new_high.append(first[k] + b[some])
        low, high = low[~wide], high[~wide]
        size = high - low
        at = np.repeat(low - np.concatenate(([0], np.cumsum(size)[:-1])), size) + np.arange(size.sum())
        symbol, goal = before[at], step[at]
        alone = np.repeat(size == 1, size) & (symbol >= separators)
        new_low.append(goal[alone])
        new_high.append(goal[alone] + 1)
        many = np.repeat(size > 1, size) & (symbol >= separators)
        if many.any():
            # the rows of one interval with one symbol go to neighbouring rows
            goal, owner = goal[many], np.repeat(np.arange(len(size)), size)[many]
            joint = np.argsort(owner * (n + 1) + goal)
            goal, owner, symbol = goal[joint], owner[joint], symbol[many][joint]
            start = np.flatnonzero(np.concatenate(([True], (owner[1:] != owner[:-1]) | (symbol[1:] != symbol[:-1]))))
            new_low.append(goal[start])
            new_high.append(goal[np.append(start[1:], len(goal)) - 1] + 1)
        low, high = np.concatenate(new_low), np.concatenate(new_high)
        fresh = ~ends[high]
        low, high = low[fresh], high[fresh]
        high, at = np.unique(high, return_index=True)
        low = low[at]
        ends[high] = True
    return rows, ends[:-1]


def as_runs(mark: np.ndarray) -> tuple[list[int], list[int]]:
    """Starts and ends of the runs of true values."""
    edge = np.flatnonzero(np.diff(np.concatenate(([False], mark, [False])).astype(np.int8)))
    return edge[::2].tolist(), edge[1::2].tolist()


FOUND = "anchor long, same long, from array<int>, until array<int>"


def searched(distinct: DataFrame, least: int) -> DataFrame:
    """Repeated starts of each distinct segment, as runs; whole groups (column ``dealt``) are in one task, sorted.

    Columns: dealt, anchor, same, body, runs, n. Groups are gathered until a text is full, so a task holds one text and
    one group at a time, both bounded.
    """

    def work(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        def flush(frame: pd.DataFrame) -> pd.DataFrame:
            marks = repeated_starts(frame.body.tolist(), frame.runs.to_numpy(np.int64), frame.n.to_numpy(np.float64), least)
            found = [as_runs(m) for m in marks]
            frame = frame[["anchor", "same"]].assign(**{"from": [f for f, _ in found], "until": [u for _, u in found]})
            return frame[[bool(f) for f, _ in found]]

        held: list[pd.DataFrame] = []
        size = 0
        for batch in batches:
            start = 0
            batch = batch.reset_index(drop=True)
            change = np.flatnonzero(np.concatenate((batch.dealt.to_numpy()[1:] != batch.dealt.to_numpy()[:-1], [False]))) + 1
            sizes = batch.body.map(len).to_numpy()
            total = np.concatenate(([0], np.cumsum(sizes)))
            if held and len(batch) and held[-1].dealt.iloc[-1] != batch.dealt.iloc[0] and size >= TEXT_BYTES:
                yield flush(pd.concat(held))
                held, size = [], 0
            for c in change:
                if size + total[c] - total[start] >= TEXT_BYTES:
                    held.append(batch.iloc[start:c])
                    yield flush(pd.concat(held))
                    held, size, start = [], 0, c
            held.append(batch.iloc[start:])
            size += total[-1] - total[start]
        if held and sum(map(len, held)):
            yield flush(pd.concat(held))

    return distinct.select("dealt", "anchor", "same", "body", "runs", "n").mapInPandas(work, FOUND)


def halved(large: DataFrame, least: int) -> DataFrame:
    """Rows of over-full groups dealt anew: each segment splits into its windows with more and with less left context.

    Columns in and out: dealt, anchor, same, body, runs, n, back, origin, shift. ``back`` is the anchor's offset in the
    body, so windows start at offsets 0 .. runs - 1 with left contexts back .. back - runs + 1. A new key hashes the
    bytes that all windows of the part's range share: from its least left context to its least right end.
    """
    schema = large.schema

    def work(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            out = []
            for r in batch.itertuples(index=False):
                middle = (r.most + r.fewest) // 2
                for fewest, most in ((r.fewest, middle), (middle + 1, r.most)):
                    if fewest > most:
                        continue
                    # starts with a left context of fewest .. most bytes
                    first, stop = max(0, r.back - most), min(r.runs, r.back - fewest + 1)
                    if first >= stop:
                        continue
                    body = r.body[first : stop + least - 1]
                    shared = r.body[r.back - fewest : r.back - most + least]
                    key = xxhash.xxh3_64_intdigest(shared + bytes([fewest % 251, most % 241]), r.anchor & (2**64 - 1))
                    same = xxhash.xxh3_64_intdigest(body)
                    key, same = (x - 2**64 if x >= 2**63 else x for x in (key, same))
                    out.append((key, r.anchor, same, body, stop - first, r.n, r.back - first, r.origin, r.shift + first, fewest, most))
            yield pd.DataFrame(out, columns=list(batch.columns))

    return large.mapInPandas(work, schema)


def repeated_windows(docs: DataFrame, key: list[str], least: int = LEAST) -> DataFrame:
    """Runs of repeated starts: the key columns, ``low`` and ``high`` (end, exclusive), one row each."""
    light = written(segments(docs, key, least))
    per = light.groupBy("anchor").agg(F.count("*").alias("total"), F.min("same").alias("lo"), F.max("same").alias("hi"))
    per = written(per.where("total >= 2").select("anchor", (F.col("lo") != F.col("hi")).alias("mixed")))
    light = written(light.join(per, "anchor"))
    # one kind of segment, many times: all its starts are repeated, and its transform has nothing to tell apart
    alone = light.where("not mixed").groupBy("anchor", "same").agg(F.max(F.col("stop") - F.col("first")).alias("runs"))
    alone = alone.select("anchor", "same", F.array(F.lit(0)).alias("from"), F.array("runs").alias("until"))
    # one occurrence of each kind brings its bytes
    kinds = light.where("mixed").groupBy("anchor", "same").agg(F.count("*").alias("n"), F.min(F.struct(*key, "first", "stop", "back")).alias("at"))
    place = kinds.select("anchor", "same", "n", "at.*").groupBy(*key).agg(F.collect_list(F.struct("anchor", "same", "n", "first", "stop", "back")).alias("cuts"))
    rows = docs.select(*key, "text").join(place, key)
    rows = rows.select(F.encode("text", "UTF-8").alias("raw"), F.explode("cuts").alias("c"))
    distinct = written(rows.select("c.anchor", "c.same", "c.n", "c.back", (F.col("c.stop") - F.col("c.first")).alias("runs"), F.expr(f"substring(raw, c.first + 1, c.stop - c.first + {least - 1})").alias("body")))
    sizes = distinct.groupBy("anchor").agg(F.sum(F.length("body")).alias("bytes"))
    crowded = written(sizes.where(F.col("bytes") > GROUP_BYTES).select("anchor"))

    small = distinct.join(crowded, "anchor", "left_anti").select(F.col("anchor").alias("dealt"), "anchor", "same", "body", "runs", "n")
    found = [searched(small.repartition("dealt").sortWithinPartitions("dealt"), least)]
    large = distinct.join(crowded, "anchor", "left_semi").select(
        F.col("anchor").alias("dealt"), "anchor", "same", "body", "runs", "n", F.col("back").cast("int").alias("back"),
        F.col("same").alias("origin"), F.lit(0).alias("shift"), F.lit(0).alias("fewest"), F.lit(least - GRAM).alias("most"),
    )
    while not large.isEmpty():
        parts = written(halved(large, least))
        merged = parts.groupBy("dealt", "anchor", "same").agg(F.sum("n").alias("n"), F.first("body").alias("body"), F.first("runs").alias("runs"), F.first("fewest").alias("fewest"), F.first("most").alias("most"), F.first("back").alias("back"))
        merged = written(merged)
        weight = merged.groupBy("dealt").agg(F.sum(F.length("body")).alias("bytes"), F.sum("n").alias("total"), F.count("*").alias("kinds"))
        # at single windows a key is the whole content, so a group has one kind and needs no search
        done = merged.join(weight.where((F.col("bytes") <= GROUP_BYTES) & (F.col("total") >= 2)), "dealt").drop("total", "kinds", "bytes")
        ready = searched(done.select("dealt", F.col("dealt").alias("anchor"), "same", "body", "runs", "n").repartition("dealt").sortWithinPartitions("dealt"), least)
        back = parts.select("dealt", "anchor", "origin", "shift", "same")
        hits = back.join(ready.withColumnRenamed("anchor", "dealt"), ["dealt", "same"])
        found.append(hits.select("anchor", F.col("origin").alias("same"), F.expr("transform(`from`, x -> x + shift)").alias("from"), F.expr("transform(until, x -> x + shift)").alias("until")))
        large = parts.join(weight.where(F.col("bytes") > GROUP_BYTES).select("dealt"), "dealt", "left_semi").select(large.columns)
        large = written(large)
    starts = alone
    for f in found:
        starts = starts.unionByName(f)
    starts = written(starts)
    hits = light.join(starts, ["anchor", "same"]).select(*key, "first", F.explode(F.arrays_zip(F.col("from").alias("f"), F.col("until").alias("u"))).alias("r"))
    return hits.select(*key, (F.col("first") + F.col("r.f")).alias("low"), (F.col("first") + F.col("r.u")).alias("high"))


def remove_repeats(docs: DataFrame, id_col: str = "doc_id", least: int = LEAST) -> DataFrame:
    """One row per document: id, n_bytes, n_removed, n_spans, ``spans`` (start and end bytes of the removed runs) and ``kept``.

    Every byte under a string of ``least`` bytes that also starts elsewhere goes; strings are judged on the input. Null
    text reads as empty; null ids and repeated ids are told apart by the row's content, and repeated rows count as copies
    of each other. Texts shorter than ``least`` bytes, and empty tables, have nothing removed.
    """
    base = docs.select(F.col(id_col).alias("id"), F.coalesce("text", F.lit("")).alias("text"))
    base = base.select("id", F.xxhash64("text").alias("own"), "text")
    # rows with one id and one text fall together with their number; the search still sees each of them
    runs = repeated_windows(base.withColumn("key", F.coalesce("id", F.lit(-1))).select("key", "own", "text"), ["key", "own"], least)
    per = runs.groupBy("key", "own").agg(F.collect_set(F.struct("low", "high")).alias("runs"))
    joined = base.withColumn("key", F.coalesce("id", F.lit(-1))).join(per, ["key", "own"], "left")
    schema = extended(docs.select(id_col), "n_bytes long, n_removed long, n_spans long, spans array<struct<low:int,high:int>>, kept binary")

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out: list[list] = [[], [], [], [], []]
            for text, runs in zip(batch.column("text"), batch.column("runs"), strict=True):
                raw = text.as_py().encode("utf-8", "surrogatepass")
                spans: list[dict] = []
                for r in sorted(runs.as_py() or [], key=lambda r: r["low"]):
                    low, high = r["low"], r["high"] + least - 1
                    if spans and low <= spans[-1]["high"]:
                        spans[-1]["high"] = max(high, spans[-1]["high"])
                    else:
                        spans.append({"low": low, "high": high})
                cuts = [0, *(x for s in spans for x in (s["low"], s["high"])), len(raw)]
                kept = b"".join(raw[a:b] for a, b in zip(cuts[::2], cuts[1::2], strict=True))
                for c, x in zip(out, (len(raw), len(raw) - len(kept), len(spans), spans, kept), strict=True):
                    c.append(x)
            kinds = (pa.int64(), pa.int64(), pa.int64(), pa.list_(pa.struct([("low", pa.int32()), ("high", pa.int32())])), pa.binary())
            yield pa.RecordBatch.from_arrays([batch.column("id"), *(pa.array(c, k) for c, k in zip(out, kinds, strict=True))], names=[id_col, "n_bytes", "n_removed", "n_spans", "spans", "kept"])

    return joined.select("id", "text", "runs").mapInArrow(work, schema)


def op10_repeated_strings(spark: SparkSession, sf_dir: str) -> DataFrame:
    result = remove_repeats(documents(spark, sf_dir, "doc_id", "text"))
    return result.select("doc_id", "n_bytes", "n_removed", "n_spans", F.sha2("kept", 256).alias("kept_sha256"))


def brute_force(texts: list[str | None], least: int = LEAST) -> list[tuple[int, int, int, str]]:
    """(n_bytes, n_removed, n_spans, kept_sha256) of each text, by counting every string of ``least`` bytes."""
    raws = [(t or "").encode("utf-8", "surrogatepass") for t in texts]
    seen: dict[bytes, int] = {}
    for raw in raws:
        for i in range(len(raw) - least + 1):
            seen[raw[i : i + least]] = seen.get(raw[i : i + least], 0) + 1
    out = []
    for raw in raws:
        gone = np.zeros(len(raw) + 1, np.int64)
        for i in range(len(raw) - least + 1):
            if seen[raw[i : i + least]] > 1:
                gone[i] += 1
                gone[i + least] -= 1
        mask = np.cumsum(gone)[: len(raw)] > 0
        kept = bytes(np.frombuffer(raw, np.uint8)[~mask])
        out.append((len(raw), int(mask.sum()), len(as_runs(mask)[0]), hashlib.sha256(kept).hexdigest()))
    return out
