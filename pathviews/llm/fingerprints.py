"""Document fingerprints that tell versions apart: invertible Bloom lookup sketches of paragraph digests.

A text's paragraphs are its lines, cut further where the hash of a word ends in zero bits: more finely among the first
words, so that short texts have several. Such cuts depend on content, so versions that share a passage share its
paragraphs. Equal paragraphs become one element with their number, so a text is a set of elements; an element holds a
digest of 32 bits and, as its check, 32 bits of that digest's hash, which also place it.

Elements are dealt by their leading bits to groups of about ``GROUP_LOAD``. A group's sketch has three rows of cells; an
element goes to one cell of each row and adds itself to the cell's count and key (exclusive or). Peeling recovers the
elements: a cell whose count is one and whose key passes its check gives an element, which is taken out of its other cells,
and so on. A group that does not peel is retried with rows twice as wide, so a fingerprint always gives back its elements.

Sketches are linear: those of two versions subtract cell by cell, fold to fewer groups or narrower rows, and what is left
after subtraction holds only what differs. Likeness peels that difference group by group, retried larger on failure; it
follows from the two fingerprints alone (``decoded`` and ``fingerprint_likeness`` do so in plain Python, for tests).

The operator is DataFrame and SQL expressions only; a document's work is in its own row, and nothing is collected.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from pathviews.llm.common import documents, written

ROWS = 3
#: Cells in a row at the first attempt and the retries; each row takes nine bits of the check.
WIDTHS = (8, 16, 32, 64, 128, 256, 512)
ROW_BITS = 9
#: Elements that a group is sized for.
GROUP_LOAD = 10
#: A word ends a paragraph if its hash has these low bits zero: (words from the text's beginning, bits), and later ones.
CUTS = ((16, 1), (64, 3))
LATER_CUT = 6
CELL = "named_struct('n', 0, 'k', 0L)"
LOW = 0xFFFFFFFF


def let(name: str, value: str, body: str) -> str:
    """SQL that evaluates ``value`` once and names it in ``body``."""
    return f"element_at(transform(array({value}), {name} -> {body}), 1)"


def elements(text: str) -> str:
    """SQL for the sorted elements of a text column: one for each different paragraph, with its number of occurrences."""
    mask = str((1 << LATER_CUT) - 1)
    for words, bits in reversed(CUTS):
        mask = f"if(i < {words}, {(1 << bits) - 1}, {mask})"
    # a word that ends its line has all low bits zero
    hashed = f"transform(split(replace({text}, '\n', '\n '), ' ', -1), x -> if(endswith(x, '\n'), shiftleft(xxhash64(x), {LATER_CUT}), xxhash64(x)))"
    ends = f"filter(sequence(0, size(h) - 1), i -> i = size(h) - 1 or (h[i] & {mask}) = 0)"
    cut = let("h", hashed, let("c", ends, "sort_array(transform(c, (e, k) -> xxhash64(slice(h, coalesce(get(c, k - 1), -1) + 2, e - coalesce(get(c, k - 1), -1)))))"))
    first = "filter(sequence(0, size(s) - 1), i -> i = 0 or s[i] <> s[i - 1])"
    digest = f"(xxhash64(s[at], coalesce(get(f, k + 1), size(s)) - at) & {LOW}L)"
    listed = let("f", first, f"array_distinct(transform(f, (at, k) -> {digest}))")
    return let("s", cut, f"sort_array(transform({listed}, x -> shiftleft(x, 32) | (xxhash64(x) & {LOW}L)))")


def placed(width: str, body: str) -> str:
    """SQL for ``body``, in which ``(shiftrightunsigned(x, by) & low) = at`` says whether x belongs to cell j."""
    return let("by", f"cast(j div {width} as int) * {ROW_BITS}", let("at", f"j % {width}", let("low", f"{width} - 1", body)))


HERE = "(shiftrightunsigned(x, by) & low) = at"


def cells(listed: str, width: str) -> str:
    """SQL for the cells (n, k) of a list of elements."""
    own = placed(width, f"aggregate(filter({listed}, x -> {HERE}), {CELL}, (a, x) -> named_struct('n', a.n + 1, 'k', a.k ^ x))")
    return f"transform(sequence(0, {ROWS} * {width} - 1), j -> {own})"


def subtracted(a: str, b: str) -> str:
    return f"zip_with({a}, {b}, (p, q) -> named_struct('n', p.n - q.n, 'k', p.k ^ q.k))"


def peeled(difference: str, width: str) -> str:
    """SQL for (left, gone, new, done): cells after peeling, and the elements only in the first and only in the second version.

    Each round takes out all elements that stand alone in a cell.
    """
    alone = lambda n: f"array_distinct(transform(filter(st.left, c -> c.n = {n} and (c.k & {LOW}L) = (xxhash64(shiftrightunsigned(c.k, 32)) & {LOW}L)), c -> c.k))"
    both = let(
        "o",
        f"filter(u, x -> {HERE})",
        let("m", f"filter(v, x -> {HERE})", "if(size(o) + size(m) = 0, c, named_struct('n', c.n - size(o) + size(m), 'k', aggregate(m, aggregate(o, c.k, (y, x) -> y ^ x), (y, x) -> y ^ x)))"),
    )
    after = f"named_struct('left', transform(st.left, (c, j) -> {placed(width, both)}), 'gone', concat(st.gone, u), 'new', concat(st.new, v), 'done', false)"
    step = let("u", alone(1), let("v", alone(-1), f"if(size(u) + size(v) = 0, named_struct('left', st.left, 'gone', st.gone, 'new', st.new, 'done', true), {after})"))
    start = f"named_struct('left', {difference}, 'gone', cast(array() as array<bigint>), 'new', cast(array() as array<bigint>), 'done', false)"
    return f"aggregate(sequence(1, {ROWS} * {width} + 1), {start}, (st, r) -> if(st.done, st, {step}))"


EMPTIED = "forall(r.left, c -> c.n = 0 and c.k = 0)"
ATTEMPTS = f"array({', '.join(map(str, WIDTHS))})"


def dealt(count: str, body: str, lists: dict[str, str]) -> str:
    """SQL for an array of ``body`` for each group of enough groups for ``count`` elements; ``lists`` names the group's part
    of each list. Elements are dealt in two steps of about half the bits each, so that a long document's dealing stays cheap."""
    outer, inner = "shiftrightunsigned(x, 64 - upper) = g", "(shiftrightunsigned(x, 64 - upper - lower) & (shiftleft(1L, lower) - 1)) = i"
    within = body
    for name in lists:
        within = let(name, f"if(lower = 0, {name}_, filter({name}_, x -> {inner}))", within)
    above = f"transform(sequence(0L, shiftleft(1L, lower) - 1), i -> {within})"
    for name, listed in lists.items():
        above = let(f"{name}_", f"if(upper = 0, {listed}, filter({listed}, x -> {outer}))", above)
    level = f"cast(greatest(0, least(20, ceil(log2(({count}) / {GROUP_LOAD}.0)))) as int)"
    every = f"flatten(transform(sequence(0L, shiftleft(1L, upper) - 1), g -> {above}))"
    return let("l", level, let("lower", "cast(l div 2 as int)", let("upper", "l - lower", every)))


def sketch(listed: str) -> str:
    """SQL for a fingerprint's groups: the cells of each at the first width that gives back all its elements."""
    tried = let("d", cells("al", "w"), let("r", peeled("d", "w"), f"named_struct('ok', {EMPTIED}, 'cells', d)"))
    nothing = f"named_struct('ok', false, 'cells', cast(array() as array<struct<n: int, k: bigint>>))"
    return dealt(f"size({listed})", f"aggregate({ATTEMPTS}, {nothing}, (s, w) -> if(s.ok, s, {tried})).cells", {"al": listed})


def sketch_text(listed: str) -> str:
    """SQL for the printed fingerprint: count and key, in hexadecimal, of every cell that is not empty."""
    cell = "if(c.n = 0 and c.k = 0, '', concat(c.n, ':', lower(hex(c.k))))"
    return f"array_join(transform({sketch(listed)}, group -> array_join(transform(group, c -> {cell}), '.')), '/')"


def likeness(a: str, b: str) -> str:
    """SQL for the Jaccard likeness of two element sets, from what peeling the sketches' difference recovers.

    Groups are sized for all elements of both. One that is equal on both sides has nothing left after subtraction; one that
    shares no element loses nothing by it, and what it holds is known, as fingerprints give back their elements.
    """
    tried = let("r", peeled(subtracted(cells("al", "w"), cells("bl", "w")), "w"), f"named_struct('ok', {EMPTIED}, 'gone', size(r.gone), 'new', size(r.new))")
    none = "named_struct('ok', {}, 'gone', {}, 'new', {})"
    # what fails at the greatest width, a matter of two equal checks among a group's few elements, is compared outright
    exact = none.format("true", "size(array_except(al, bl))", "size(array_except(bl, al))")
    apart = none.format("true", "size(al)", "size(bl)")
    group = f"if(al = bl, {none.format('true', '0', '0')}, if(not arrays_overlap(al, bl), {apart}, {let('t', f'aggregate({ATTEMPTS}, ' + none.format('false', '0', '0') + f', (s, w) -> if(s.ok, s, {tried}))', f'if(t.ok, t, {exact})')}))"
    sums = f"aggregate({dealt(f'size({a}) + size({b})', group, {'al': a, 'bl': b})}, named_struct('gone', 0, 'new', 0), (s, t) -> named_struct('gone', s.gone + t.gone, 'new', s.new + t.new))"
    return let("z", sums, f"cast(size({a}) - z.gone as double) / (size({a}) + z.new)")


def decoded(fingerprint: str) -> set[int]:
    """The elements that a printed fingerprint gives back, by peeling each of its groups (plain Python, for tests)."""
    import xxhash

    found: set[int] = set()
    for group in fingerprint.split("/"):
        left = [(int(n), int(k, 16)) if c else (0, 0) for c in group.split(".") for n, _, k in [c.partition(":")]]
        width = len(left) // ROWS
        while True:
            alone = {k for n, k in left if n == 1 and k & LOW == xxhash.xxh64_intdigest((k >> 32).to_bytes(8, "little"), 42) & LOW}
            if not alone:
                break
            found |= alone
            for x in alone:
                for row in range(ROWS):
                    at = row * width + ((x >> row * ROW_BITS) & (width - 1))
                    left[at] = (left[at][0] - 1, left[at][1] ^ x)
        if any(n or k for n, k in left):
            raise ValueError("a group does not peel")
    return found


def fingerprint_likeness(a: str, b: str) -> float:
    """The likeness of two printed fingerprints, from nothing but them (plain Python, for tests)."""
    x, y = decoded(a), decoded(b)
    return len(x & y) / len(x | y)


def following(docs: DataFrame) -> DataFrame:
    """For each distinct (id, own): n, and the next row's id and own in descending id order; after the last, the first.

    Null ids come last; rows with one id go by their text's hash. A range sort of ids alone gives each row a number that
    runs on within its partition; the next row is found by joining on it, and over partition ends by one row each.
    """
    keys = docs.groupBy("id", "own").agg(F.max("n").alias("n"))
    ordered = keys.repartitionByRange(F.desc_nulls_last("id"), F.asc("own")).sortWithinPartitions(F.desc_nulls_last("id"), F.asc("own"))
    ordered = written(ordered.withColumn("at", F.monotonically_increasing_id()))
    first = ordered.groupBy(F.shiftright("at", 33).alias("part")).agg(F.min(F.struct("at", "id", "own")).alias("f"), F.max("at").alias("end"))
    order = W.orderBy("part")  # one row for each partition of the sort
    after = first.select("end", F.lead("f").over(order).alias("f"), F.first("f").over(order.rowsBetween(W.unboundedPreceding, W.unboundedFollowing)).alias("top"))
    ends = after.select(F.col("end").alias("at"), F.coalesce("f", "top").alias("f"))
    then = ordered.select((F.col("at") - 1).alias("at"), F.struct("at", "id", "own").alias("g"))
    found = ordered.join(then, "at", "left").join(ends, "at", "left").withColumn("next", F.coalesce("f", "g"))
    return written(found.select("id", "own", "n", F.col("next.id").alias("next_id"), F.col("next.own").alias("next_own")))


def compared_versions(docs: DataFrame, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """Each document's fingerprint, that of its edited text, and the likeness of its own to that and to the next document's.

    The edited text has its last floor(n / 2) code points replaced by the first as many (or all) of the next document in
    descending id order. Null text reads as empty, which is one empty paragraph; null ids are one id of their own, last in
    order (the least long counts as null). Repeated rows come back repeated. Texts are shuffled once, their needed heads once more. A single document
    follows itself.
    """
    base = docs.select(F.col(id_col).alias("id"), F.coalesce(F.col(text), F.lit("")).alias("text")).withColumn("own", F.xxhash64("text"))
    order = following(base.select("id", "own", F.length("text").cast("long").alias("n")))
    held = F.coalesce("id", F.lit(-(2**63))).alias("key")
    order = order.select(held, "own", "n", F.coalesce("next_id", F.lit(-(2**63))).alias("next_key"), "next_own")
    # the same columns in both uses, so that the texts are shuffled once
    texts = base.select(held, "own", "text", F.expr(elements("text")).alias("a")).repartition("key", "own")
    need = order.select(F.col("next_key").alias("key"), F.col("next_own").alias("own"), F.col("key").alias("for_key"), F.col("own").alias("for_own"), F.floor(F.col("n") / 2).cast("int").alias("m"))
    # repeated rows of one id and text would give their head twice
    heads = texts.join(need, ["key", "own"]).select("for_key", "for_own", F.expr("substring(text, 1, m)").alias("head"), F.col("a").alias("next_set"))
    heads = heads.groupBy("for_key", "for_own").agg(F.min("head").alias("head"), F.min("next_set").alias("next_set"))
    heads = heads.select(F.col("for_key").alias("key"), F.col("for_own").alias("own"), "head", "next_set")
    joined = texts.join(heads, ["key", "own"])
    n = F.length("text")
    edited = F.concat(F.expr("substring(text, 1, length(text) - length(text) div 2)"), "head")
    both = joined.select(F.expr(f"nullif(key, {-(2**63) + 1} - 1)").alias("id"), n.cast("long").alias("n_chars"), "a", edited.alias("edited"), "next_set")
    sets = both.select("id", "n_chars", F.sha2("edited", 256).alias("edited_sha256"), "a", F.expr(elements("edited")).alias("e"), "next_set")
    return sets.select(
        F.col("id").alias(id_col), "n_chars", "edited_sha256",
        F.expr(sketch_text("a")).alias("fingerprint"), F.expr(sketch_text("e")).alias("edited_fingerprint"),
        F.expr(likeness("a", "e")).alias("near_edited"), F.expr(likeness("a", "next_set")).alias("near_next"),
    )


def op4_invertible_sketch(spark: SparkSession, sf_dir: str) -> DataFrame:
    return compared_versions(documents(spark, sf_dir, "doc_id", "text"))

