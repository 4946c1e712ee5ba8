"""Each operator against brute force on small fixtures, and on odd and empty tables."""

import hashlib
import random
import zlib
from collections import Counter

import duckdb
import numpy as np
import pandas as pd
from pathviews import _tokenizer_assets
import pytest
import xxhash
from hypothesis import given, settings
from hypothesis import strategies as st

from pathviews.llm import fingerprints, langid, licenses, line_dedup, media, mixing, packing, paragraphs, simhash, suffix_dedup
from pathviews.llm.common import bit_counts, components

TOKENS = _tokenizer_assets.path("word_bpe_49k.json")


@pytest.fixture(scope="module")
def docs(small):
    return pd.read_parquet(f"{small}/documents.parquet")


# 1 packing
@given(st.text(max_size=60))
@settings(max_examples=150, deadline=None)
def test_word_memory_gives_the_tokenizers_ids(text):
    t = packing.tokenizer_of(TOKENS)
    assert t.ids(text) == np.array(t.tokenizer.encode(text, add_special_tokens=False).ids, "<u4").tobytes()


def test_a_vocabulary_of_other_rules_is_asked_itself(tmp_path):
    from tokenizers import Tokenizer

    assert packing.tokenizer_of(TOKENS).by_words
    path = _tokenizer_assets.path("byte_bpe_50k.json")
    t = packing.WordTokenizer(path)
    text = "Two  Words, and\nmore: it's 12"
    assert not t.by_words and t.ids(text) == np.array(Tokenizer.from_file(path).encode(text, add_special_tokens=False).ids, "<u4").tobytes()


def test_plan_places_every_piece_once():
    rng = random.Random(1)
    histogram = Counter(min(2048, int(rng.expovariate(1 / 500)) + 1) for _ in range(4000))
    made = packing.plan(dict(histogram))
    used = Counter()
    for length, first, end, _, _ in made.rows:
        assert first == used[length] and end > first
        used[length] = end
    assert used == histogram
    assert made.padding < 0.02 * sum(k * v for k, v in histogram.items())


def test_least_squares_is_nonnegative_and_fits():
    columns = packing.combinations(64, 4)
    counts = np.zeros(65)
    counts[[20, 44]] = 50
    keep = columns[(counts[columns] > 0).sum(axis=1) == (columns > 0).sum(axis=1)]
    x = packing.nonnegative_repeats(keep, counts)
    assert (x >= 0).all() and abs(x.sum() - 50) < 1


def check_packing(rows, texts):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(TOKENS)
    for _, g in rows.groupby("sequence_id"):
        g = g.sort_values("offset")
        assert (g.offset.to_numpy() == np.concatenate(([0], np.cumsum(g.length)[:-1]))).all() and g.length.sum() <= 2048
    own = rows[rows.doc_id.notna()].groupby("doc_id")
    for doc, text in texts.items():
        ids = [*t.encode(text or "", add_special_tokens=False).ids, 1]
        g = own.get_group(doc).sort_values("start")
        assert g.length.sum() == len(ids) and (g.doc_tokens == len(ids)).all()
        for r in g.itertuples():
            assert zlib.crc32(np.array(ids[int(r.start) : int(r.start + r.length)], "<u4").tobytes()) == r.ids_crc32


def test_packing_round_trip(spark, small, docs):
    rows = packing.op1_nnls_packing(spark, small).toPandas()
    check_packing(rows, dict(zip(docs.doc_id, docs.text, strict=True)))


# 2 lines
@given(st.text("abc ", max_size=12), st.text("abc ", max_size=12), st.integers(0, 8))
@settings(max_examples=300, deadline=None)
def test_edit_distance_within(a, b, most):
    assert line_dedup.within(a, b, most) == (line_dedup.edit_distance(a, b) <= most)


def test_many_edit_distances_at_once():
    rng = random.Random(5)
    body = [""]
    for alphabet in ("ab", "some plain letters", "äß漢字🙂 x"):
        for n in (1, 5, 63, 64, 65, 128, 129, 300, 700):
            x = [rng.choice(alphabet) for _ in range(n)]
            y = [rng.choice(alphabet) if rng.random() < 0.2 else c for c in x if rng.random() > 0.1]
            body += ["".join(x), "".join(y), "".join(x[: n // 2] + y[n // 3 :])]
    i, j = (np.array([rng.randrange(len(body)) if k else n for n in range(len(body) - 1) for k in range(12)]) + d * np.array([k == 0 for _ in range(len(body) - 1) for k in range(12)]) for d in (0, 1))
    most = np.array([max(len(body[a]), len(body[b])) // rng.choice([2, 4, 6, 30]) for a, b in zip(i, j, strict=True)])
    got = line_dedup.Texts(body).within(i, j, most)
    assert got.tolist() == [line_dedup.within(body[a], body[b], int(k)) for a, b, k in zip(i, j, most, strict=True)]
    assert 0 < got.sum() < len(got)


def test_pairs_already_marked_are_not_looked_at(monkeypatch):
    looked = []
    plain = line_dedup._near_offsets

    def counted(frame, open_pairs):
        for i, j in plain(frame, open_pairs):
            looked.append(len(i))
            yield i, j

    monkeypatch.setattr(line_dedup, "_near_offsets", counted)
    frame = pd.DataFrame({"block": [line_dedup.PLAIN_BANDS[0]] * 200, "line": range(200)} | {v: [7] * 200 for v in line_dedup.MET})
    assert len(next(line_dedup.near_members(iter([frame])))) == 200
    assert sum(looked) == 199  # one pass over neighbours, not 19,900 pairs


def test_lines_against_all_pairs(spark, small, docs):
    want = line_dedup.brute_force(dict(zip(docs.doc_id, docs.text, strict=True)))
    got = {r.doc_id: list(r.removed_lines) for r in line_dedup.op2_fuzzy_lines(spark, small).collect()}
    assert got == want


def test_large_line_buckets_give_the_same(spark, small, docs, monkeypatch):
    monkeypatch.setattr(line_dedup, "TILE_ROWS", 2)
    want = line_dedup.brute_force(dict(zip(docs.doc_id, docs.text, strict=True)))
    got = {r.doc_id: list(r.removed_lines) for r in line_dedup.op2_fuzzy_lines(spark, small).collect()}
    assert got == want


def test_line_recall_by_edit_similarity_alone(spark):
    docs = pd.read_parquet("/root/testdata/sf0.01/documents.parquet")[["doc_id", "text"]].head(400)
    want = line_dedup.brute_force(dict(zip(docs.doc_id, docs.text, strict=True)))
    got = {r.doc_id: set(r.removed_lines) for r in line_dedup.drop_fuzzy_lines(spark.createDataFrame(list(docs.itertuples(index=False)), "doc_id long, text string")).collect()}
    gone = sum(len(x) for x in want.values())
    assert sum(len(got[d] & set(x)) for d, x in want.items()) >= 0.99 * gone
    assert sum(len(got[d] - set(x)) for d, x in want.items()) <= 0.005 * gone


def test_removed_lines_leave_a_column_of_that_name(spark):
    df = spark.createDataFrame([(1, "some line here", "x", 7), (2, "some line here", "y", 8)], "doc_id long, text string, removed_lines string, key_id long")
    got = {r.doc_id: r for r in line_dedup.drop_fuzzy_lines(df).collect()}
    assert (got[1].removed_lines, got[1].key_id, got[2].removed_lines, got[2].key_id) == ("x", 7, "y", 8)
    assert list(got[1][line_dedup.removed_name(df.columns)]) == [] and list(got[2][line_dedup.removed_name(df.columns)]) == [0]


def test_lines_with_a_word_replaced_and_short_repeats_go(spark):
    rng = random.Random(11)
    word = lambda: "".join(rng.choice("abcdefghijklmnop") for _ in range(6))
    pairs = []
    for n in range(5, 55):
        for _ in range(4):
            words = [word() for _ in range(n)]
            other = list(words)
            for i in rng.sample(range(n), max(1, n // 8)):
                other[i] = word()
            pairs.append((" ".join(words), " ".join(other)))
    rows = [(2 * i + k, line) for i, pair in enumerate(pairs) for k, line in enumerate(pair)]
    assert all(line_dedup.alike(a, b) for a, b in pairs)
    got = {r.doc_id: list(r.removed_lines) for r in line_dedup.drop_fuzzy_lines(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert not any(got[2 * i] for i in range(len(pairs)))
    assert sum(got[2 * i + 1] == [0] for i in range(len(pairs))) >= 0.98 * len(pairs)
    short = spark.createDataFrame([(1, "Read more\n---\n"), (2, "read  more\n---\n")], "doc_id long, text string")
    assert {r.doc_id: (r.text, list(r.removed_lines)) for r in line_dedup.drop_fuzzy_lines(short).collect()} == {1: ("Read more\n---\n", []), 2: ("---\n", [0])}


# 3 paragraphs
def test_bands_reach_their_recall():
    for s in (0.7, 0.8, 0.9):
        b, r = paragraphs.tuned_bands(s, 0.98)
        assert 1 - (1 - s**r) ** b >= 0.98


def test_planted_passage_is_found_and_clean_text_stays(spark):
    rng = random.Random(7)
    text = lambda n: " ".join("".join(rng.choice("abcdefghij") for _ in range(6)) for _ in range(n))
    passage = text(60)
    rows = {i: (f"{text(80)} {passage} {text(80)}" if i < 3 else text(200)) for i in range(9)}
    df = spark.createDataFrame(list(rows.items()), "doc_id long, text string")
    got = {r.doc_id: (r.n_repeated, r.n_removed) for r in paragraphs.drop_repeated_paragraphs(df).collect()}
    assert got == paragraphs.brute_force(rows)
    assert got[0] == (1, 0) and got[1] == got[2] == (1, 1) and all(got[i] == (0, 0) for i in range(3, 9))


def test_passages_in_short_lines_and_in_tiles_are_found(spark, monkeypatch):
    monkeypatch.setattr(paragraphs, "TILE_ROWS", 2)
    rng = random.Random(8)
    text = lambda n: " ".join("".join(rng.choice("abcdefghij") for _ in range(6)) for _ in range(n))
    rows, planted = {}, []
    for i in range(60):
        passage = text(rng.randint(51, 70)).split()
        broken = "\n".join(" ".join(passage[k : k + 3]) for k in range(0, len(passage), 3))
        rows |= {3 * i: f"{text(40)}\n{broken}\n{text(40)}", 3 * i + 1: f"{text(30)} {' '.join(passage)} {text(20)}", 3 * i + 2: text(120)}
        planted.append(3 * i + 1)
    got = {r.doc_id: (r.n_repeated, r.n_removed) for r in paragraphs.drop_repeated_paragraphs(spark.createDataFrame(list(rows.items()), "doc_id long, text string")).collect()}
    assert sum(got[d][1] > 0 for d in planted) >= 59
    assert all(got[d][1] == 0 for d in rows if d not in planted)


def test_paragraphs_nearly_all_pairs(spark, small, docs):
    want = paragraphs.brute_force(dict(zip(docs.doc_id, docs.text, strict=True)))
    got = {r.doc_id: (r.n_repeated, r.n_removed) for r in paragraphs.op3_paragraph_minhash(spark, small).collect()}
    assert sum(got[d] == want[d] for d in want) >= 0.98 * len(want)


# 4 sketches
def paragraph_set(text):
    words = text.replace("\n", "\n ").split(" ")
    held, found = [], []
    for i, w in enumerate(words):
        h = xxhash.xxh64_intdigest(w.encode(), 42)
        held.append(w)
        bits = next((b for n, b in fingerprints.CUTS if i < n), fingerprints.LATER_CUT)
        if w.endswith("\n") or i == len(words) - 1 or h % (1 << bits) == 0:
            found.append(tuple(held))
            held = []
    return set(Counter(found).items())


def likeness(a, b):
    x, y = paragraph_set(a), paragraph_set(b)
    return len(x & y) / len(x | y)


def test_sketches_recover_differences(spark, small, docs):
    got = {r.doc_id: r for r in fingerprints.op4_invertible_sketch(spark, small).collect()}
    order = docs.sort_values("doc_id", ascending=False).reset_index(drop=True)
    for i, (doc, text) in enumerate(zip(order.doc_id, order.text, strict=True)):
        after = order.text[(i + 1) % len(order)]
        m = len(text) // 2
        edited = text[: len(text) - m] + after[:m]
        r = got[doc]
        assert r.n_chars == len(text) and r.edited_sha256 == hashlib.sha256(edited.encode()).hexdigest()
        assert r.near_edited == pytest.approx(likeness(text, edited)) and r.near_next == pytest.approx(likeness(text, after))
        # the fingerprints alone give back their elements, and the same likeness
        assert len(fingerprints.decoded(r.fingerprint)) == len(paragraph_set(text))
        assert r.near_edited == pytest.approx(fingerprints.fingerprint_likeness(r.fingerprint, r.edited_fingerprint))
        assert r.near_next == pytest.approx(fingerprints.fingerprint_likeness(r.fingerprint, got[order.doc_id[(i + 1) % len(order)]].fingerprint))
    same = docs[docs.duplicated("text", keep=False)]
    for _, g in same.groupby("text"):
        assert len({got[d].fingerprint for d in g.doc_id}) == 1
    assert np.mean([r.near_edited > r.near_next for r in got.values()]) >= 0.95


def test_many_differences_are_retried(spark):
    a = "\n".join(f"line {i}" for i in range(900))
    b = "\n".join(f"line {i}" for i in range(450, 1500))
    got = {r.doc_id: r for r in fingerprints.compared_versions(spark.createDataFrame([(2, a), (1, b)], "doc_id long, text string")).collect()}
    assert got[2].near_next == pytest.approx(likeness(a, b))


# 5 media
@given(st.binary(min_size=1, max_size=9000))
@settings(max_examples=60, deadline=None)
def test_payload_round_trip(raw):
    payload = raw + b"\0" * (-len(raw) % 64)
    stored = media.store_payload(payload)
    assert media.read_payload(stored)[0] == payload
    assert media.read_avi(stored).frames and stored[:4] == b"RIFF"


def baseline(block_values):
    """A grey baseline JPEG of flat 8 x 8 blocks in a row, written with one-symbol-per-size codes."""
    q = bytes([0]) + bytes([8] * 64)
    dc = bytes([0]) + bytes([0, 0, 0, 12] + [0] * 12) + bytes(range(12))
    ac = bytes([0x10]) + bytes([1] + [0] * 15) + bytes([0])
    bits, before = "", 0
    for v in block_values:
        d = (v - 128) - before
        before = v - 128
        s = abs(d).bit_length()
        bits += f"{s:04b}" + (f"{d if d > 0 else d + (1 << s) - 1:0{s}b}" if s else "") + "0"
    bits += "1" * (-len(bits) % 8)
    coded = media.stuffed(np.array([int(bits[i : i + 8], 2) for i in range(0, len(bits), 8)], np.uint8)).tobytes()
    frame = bytes([8]) + (8).to_bytes(2, "big") + (8 * len(block_values)).to_bytes(2, "big") + bytes([1, 1, 0x11, 0])
    return b"\xff\xd8" + media._segment(0xDB, q) + media._segment(0xC0, frame) + media._segment(0xC4, dc) + media._segment(0xC4, ac) + media._segment(0xDA, bytes([1, 1, 0, 0, 63, 0])) + coded + b"\xff\xd9"


def test_baseline_frames_and_shots(spark):
    dark, light = baseline([20, 22, 19]), baseline([220, 214, 230])
    assert np.abs(media.decode(dark)[:, ::8].astype(int) - [[20, 22, 19]] * 8).max() <= 1
    movie = media.write_avi([dark, dark, light, light, light, dark], 24, 8)
    broken = movie[:30]
    rows = media.clips(spark.createDataFrame([(1, movie), (2, broken), (3, None), (4, b"")], "id long, content binary")).collect()
    assert [(r.id, r.first_frame, r.end_frame) for r in rows if r.id == 1] == [(1, 0, 2), (1, 2, 5), (1, 5, 6)]
    assert all(r.clip == -1 and r.error for r in rows if r.id != 1) and len(rows) == 6
    at = dark.index(b"\xff\xdb")
    short = dark[: at + 2] + b"\x00\x13" + dark[at + 4 :]  # a quantiser segment that ends too soon
    torn = [media.write_avi([x], 24, 8) for x in (short, dark[: at + 9], dark[:-9], b"")]
    rows = media.clips(spark.createDataFrame(list(enumerate(torn)), "id long, content binary")).collect()
    assert sorted(r.id for r in rows) == [0, 1, 2, 3] and all((r.clip == -1) == bool(r.error) for r in rows) and rows[0].error
    without_index = movie[: movie.rfind(b"idx1")]
    assert media.read_avi(without_index).frames == media.read_avi(movie).frames


def test_media_query(spark, small, docs):
    got = {r.doc_id: r for r in media.op5_motion_jpeg(spark, small).collect()}
    for doc, text in zip(docs.doc_id, docs.text, strict=True):
        raw = text.encode()
        payload = raw + b"\0" * (-len(raw) % 64 or (0 if raw else 64))
        r = got[doc]
        assert (r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32) == (len(raw), len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-64:]))


# 6 SimHash
def test_codes_are_perfect():
    for bits, generator in simhash.FIELDS:
        leaders = simhash.coset_leaders(bits, generator)
        radius = max(int(x).bit_count() for x in leaders)
        assert radius == {23: 3, 15: 1, 3: 1}[bits]


def test_anchor_pairs_against_all_pairs(spark):
    rng = np.random.default_rng(3)
    base = rng.integers(0, 2**63, 40).astype(np.uint64)
    near = [int(b) ^ sum(1 << int(i) for i in rng.choice(64, k, replace=False)) for b in base for k in (1, 2, 3)]
    fps = np.unique(np.array([*map(int, base), *near], np.uint64))
    df = spark.createDataFrame(pd.DataFrame({"fp": fps.view(np.int64)}))
    got = {(r.a, r.b) for r in simhash.near_pairs(df).collect()}
    s = fps.view(np.int64).tolist()
    assert got == {(min(x, y), max(x, y)) for i, x in enumerate(s) for y in s[:i] if ((x ^ y) & (2**64 - 1)).bit_count() <= 2}


def test_groups_against_brute_force(spark, small, docs):
    import xxhash

    def fp(text):
        w = text.encode().lower().split()
        if not w:
            return 0
        h = [xxhash.xxh64_intdigest(b" ".join(w[i : i + 3]), 42) for i in range(max(1, len(w) - 2))]
        return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))

    fps = {d: fp(t) for d, t in zip(docs.doc_id, docs.text, strict=True)}
    root = {d: d for d in fps}
    changed = True
    while changed:
        changed = False
        for a in fps:
            for b in fps:
                if (fps[a] ^ fps[b]).bit_count() <= 2 and root[b] < root[a]:
                    root[a], changed = root[b], True
    got = {r.doc_id: (r.fingerprint, r.component_id) for r in simhash.op6_simhash_groups(spark, small).collect()}
    assert got == {d: (f"{fps[d]:016x}", root[d]) for d in fps}


def test_copy_groups_against_brute_force(spark):
    rng = random.Random(9)
    wide = [[rng.getrandbits(64) for _ in range(simhash.COPY_TABLES)] for _ in range(60)]
    for i in range(60):
        for flips in (1, 2, 4, 6, 12, 30):
            x = list(wide[i])
            for b in rng.sample(range(64 * simhash.COPY_TABLES), flips):
                x[b // 64] ^= 1 << b % 64
            wide.append(x)
    signed = lambda x: x - 2**64 if x >> 63 else x
    df = spark.createDataFrame([(i, *map(signed, x)) for i, x in enumerate(wide)], "kind long, " + ", ".join(f"{f} long" for f in simhash.WIDE))
    got = {r.kind: r.root for r in simhash.copy_groups(df).collect()}
    # words of a table follow the least of their kind, and those link
    mask, root = (1 << 48) - 1, list(range(len(wide)))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for t in range(simhash.COPY_TABLES):
        first = {}
        for i, x in enumerate(wide):
            first.setdefault(x[t] & mask, i)
        for i, x in enumerate(wide):
            a, b = find(i), find(first[x[t] & mask])
            root[max(a, b)] = min(a, b)
        kinds = list(first.items())
        for n, (w, i) in enumerate(kinds):
            for v, j in kinds[:n]:
                if (w ^ v).bit_count() <= simhash.COPY_DISTANCE and sum((p ^ q).bit_count() for p, q in zip(wide[i], wide[j], strict=True)) <= simhash.COPY_APART:
                    a, b = find(i), find(j)
                    root[max(a, b)] = min(a, b)
    want = {i: find(i) for i in range(len(wide))}
    sizes = Counter(want.values())
    assert got == {i: r for i, r in want.items() if sizes[r] > 1}


def test_near_copies_go_and_rows_of_one_id_are_told_apart(spark):
    rng = random.Random(12)
    word = lambda: "".join(rng.choice("abcdefghij") for _ in range(6))
    rows, caught = [], 0
    for i in range(40):
        words = [word() for _ in range(300)]
        near = list(words)
        for k in rng.sample(range(300), 3):  # a Jaccard similarity of about 0.9
            near[k] = word()
        rows += [(2 * i, " ".join(words)), (2 * i + 1, " ".join(near))]
    rows += [(500, "one text of its own here and now"), (500, "quite another text under the same number"), (500, "one text of its own here and now"), (None, None)]
    kept = [(r.doc_id, r.text) for r in simhash.keep_one(spark.createDataFrame(rows, "doc_id long, text string")).collect()]
    caught = sum((2 * i + 1) not in {d for d, _ in kept} for i in range(40))
    assert caught >= 34 and all(2 * i in {d for d, _ in kept} for i in range(40))
    assert sorted(t for d, t in kept if d == 500) == sorted({t for d, t in rows if d == 500}) and (None, None) in kept


def test_bit_counts_of_long_runs():
    rng = np.random.default_rng(1)
    v = rng.integers(0, 2**63, 3000).astype(np.uint64)
    starts = np.array([0, 1, 254, 700, 1500])
    want = [[int(((v[a:b] >> np.uint64(k)) & np.uint64(1)).sum()) for k in range(64)] for a, b in zip(starts, [*starts[1:], 3000], strict=True)]
    assert (bit_counts(v, starts) == want).all()


def test_components(spark):
    rng = random.Random(2)
    links = [(rng.randrange(300), rng.randrange(300)) for _ in range(220)] + [(i, i + 1) for i in range(1000, 1060)]
    root = {x: x for p in links for x in p}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a, b in links:
        root[max(find(a), find(b))] = min(find(a), find(b))
    got = {r.node: r.component for r in components(spark.createDataFrame(links, "a long, b long"), "a", "b").collect()}
    assert got == {x: find(x) for a, b in links if a != b for x in (a, b)}


# 7 mixing
def test_mixture_reaches_its_target(spark):
    rows = [(i, "big" if i % 10 else f"s{i // 10 % 7}", "w " * (20 + i % 9)) for i in range(3000)]
    docs = spark.createDataFrame(rows, "doc_id long, source string, text string")
    got = mixing.schedule(docs, repeat_limit=1.7, entropy_share=0.99).toPandas()
    total = pd.DataFrame(rows, columns=["doc_id", "source", "text"]).assign(n=lambda d: d.text.str.split().str.len()).groupby("source").n.sum()
    shown = got.groupby("source").tokens.sum() / total
    assert shown["big"] == 1 and shown.max() <= 1.7 and shown.max() > 1.6
    assert (got.groupby("doc_id").size() >= 1).all() and got.doc_id.nunique() == 3000
    place = got.groupby(["source", "block", "round"]).position
    assert (place.min() == 1).all() and (place.max() == place.size()).all()
    again = mixing.schedule(docs, repeat_limit=1.7, entropy_share=0.99).toPandas()
    assert sorted(got.itertuples(index=False)) == sorted(again.itertuples(index=False))


def test_exponent_meets_entropy(spark):
    totals = spark.createDataFrame([("a", 900, 9), ("b", 60, 3), ("c", 40, 2)], "source string, tokens long, docs long")
    e = mixing.bisected_exponent(totals, entropy_share=0.8, repeat_limit=1e9)
    p = np.array([0.9, 0.06, 0.04]) ** e
    p /= p.sum()
    assert -(p * np.log(p)).sum() / np.log(3) == pytest.approx(0.8, abs=1e-4)


def test_mixture_equals_sql(spark, small):
    con = duckdb.connect()
    con.sql(f"CREATE VIEW documents AS SELECT * FROM '{small}/documents.parquet'")
    want = con.sql(mixing.schedule_sql())
    got = mixing.op7_temperature_mixing(spark, small)
    assert sorted(got.columns) == sorted(want.columns)
    rows = lambda found, names: sorted(tuple(r[names.index(c)] for c in sorted(names)) for r in found)
    assert rows([tuple(r) for r in got.collect()], got.columns) == rows(want.fetchall(), want.columns)
    assert got.select("repeats").distinct().count() > 1


# 8 language
def test_forward_backward_is_exact():
    rng = np.random.default_rng(2)
    for n in (1, 127, 128, 129, 500):
        emit, fresh = rng.normal(0, 2, (n, 3)), rng.random(n) < 0.05
        fresh[0] = True
        moves, opening = rng.normal(0, 1, (3, 3)), rng.normal(0, 1, 3)
        cuts = [*np.flatnonzero(fresh), n]
        want = np.zeros((n, 3))
        for a, b in zip(cuts[:-1], cuts[1:], strict=True):
            f, g = np.zeros((b - a, 3)), np.ones((b - a, 3))
            f[0] = np.exp(opening + emit[a])
            for i in range(1, b - a):
                f[i] = f[i - 1] @ np.exp(moves) * np.exp(emit[a + i])
                f[i] /= f[i].sum()
            for i in range(b - a - 2, -1, -1):
                g[i] = np.exp(moves) @ (np.exp(emit[a + i + 1]) * g[i + 1])
                g[i] /= g[i].sum()
            want[a:b] = f * g / (f * g).sum(axis=1, keepdims=True)
        assert np.allclose(langid.forward_backward(emit, fresh, moves, opening), want, atol=1e-9)


def test_transition_marginals_are_the_gradient_of_the_partition():
    rng = np.random.default_rng(4)
    emit, fresh = rng.normal(0, 2, (300, 3)), rng.random(300) < 0.05
    fresh[0] = True
    moves, opening = rng.normal(0, 1, (3, 3)), rng.normal(0, 1, 3)

    def log_partition(moves):
        total, v = 0.0, None
        for i in range(300):
            if fresh[i]:
                total += np.log(v.sum()) if v is not None else 0.0
                v = np.exp(opening + emit[i])
            else:
                v = v @ np.exp(moves) * np.exp(emit[i])
            total += np.log(v.sum())
            v = v / v.sum()
        return total

    _, joint = langid.forward_backward(emit, fresh, moves, opening, pairs=True)
    for a in range(3):
        for b in range(3):
            up, down = moves.copy(), moves.copy()
            up[a, b] += 1e-5
            down[a, b] -= 1e-5
            assert (log_partition(up) - log_partition(down)) / 2e-5 == pytest.approx(joint[a, b], rel=1e-4)


def test_features_of_a_word_do_not_depend_on_its_neighbours():
    rng = random.Random(3)
    words = ["".join(rng.choice("abc\u00e4\u4e2d") for _ in range(rng.randint(1, 9))) for _ in range(200)]
    flat, starts = langid.features(words, {words[0]: 3})
    for w, own in zip(words, np.split(flat, starts[1:]), strict=True):
        alone, _ = langid.features([w], {words[0]: 3})
        assert sorted(alone) == sorted(own) and len(own) >= 2 * len(w)


def test_held_out_accuracy_and_switched_text(spark, small, docs):
    got = langid.op8_language_crf(spark, small).toPandas().merge(docs[["doc_id", "lang"]], on="doc_id")
    assert (got.held_out == [zlib.crc32(str(d).encode()) % 3 == 1 for d in got.doc_id]).all()
    assert (got[got.held_out].lang_pred == got[got.held_out].lang).mean() >= 0.95
    assert got.score.between(0, 1).all()
    model = langid.train(langid.labelled(spark.createDataFrame(docs[["doc_id", "lang", "text"]])))
    en, de = docs[docs.lang == "en"].text.iloc[0][:900], docs[docs.lang == "de"].text.iloc[0][:900]
    mix = langid.predictions(spark.createDataFrame([(1, f"{en} {de}")], "doc_id long, text string"), model).first()["mix"]
    assert mix["en"] > 0.25 and mix["de"] > 0.25


# 9 licences
def test_licences_and_inheritance(spark):
    rows = [
        ("r/LICENSE", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software"),
        ("r/a/x.py", "code\nmore code"), ("r/a/b/LICENSE.txt", "Licensed under the Apache License, Version 2.0"), ("r/a/b/c/d/y.py", "print(1)"),
        ("r/a/b/z.py", "# This work is licensed under the GNU General Public License, version 3.\ncode"), ("q/w.py", "no word of it"), (None, "x"), ("r/n.py", None),
    ]
    got = {r.path: (r.licence, r.from_directory) for r in licenses.inherited(licenses.scanned(spark.createDataFrame(rows, "path string, text string"))).collect()}
    assert got == {"r/LICENSE": ("MIT", None), "r/a/x.py": ("MIT", "r"), "r/a/b/LICENSE.txt": ("Apache-2.0", None), "r/a/b/c/d/y.py": ("Apache-2.0", "r/a/b"), "r/a/b/z.py": ("GPL-3.0", None), "q/w.py": (None, None), None: (None, None), "r/n.py": ("MIT", "r")}


def test_licence_lines_of_the_corpus(spark, small, docs):
    got = {r.doc_id: r for r in licenses.op9_license_scan(spark, small).collect()}
    known = {"GNU General Public License": "GPL-3.0", "MIT License": "MIT", "CC BY-NC 4.0": "CC-BY-NC-4.0", "Apache License": "Apache-2.0"}
    for doc, text in zip(docs.doc_id, docs.text, strict=True):
        marks = [v for k, v in known.items() if k in text]
        assert got[doc].own_licence == (marks[0] if marks else None)
    # inheritance by walking up from each file
    holds: dict[str, str] = {}
    for r in got.values():
        if r.is_licence_file and r.own_licence:
            at = r.path.rpartition("/")[0]
            holds[at] = min(r.own_licence, holds.get(at, r.own_licence))
    inherited = 0
    for r in got.values():
        at = r.path
        while at and r.own_licence is None:
            at = at.rpartition("/")[0]
            if at in holds:
                break
        want = (r.own_licence, None) if r.own_licence else (holds.get(at), at if at in holds else None)
        inherited += want[1] is not None
        assert (r.licence, r.from_directory) == want
    assert inherited > 0 and any(r.is_licence_file for r in got.values())


def test_wrapped_and_buried_licences_are_found(spark):
    rng = random.Random(6)
    text = lambda n: " ".join("".join(rng.choice("abcdefghij") for _ in range(6)) for _ in range(n))
    rows = [
        ("a.c", "This program is free software:\nyou can redistribute it and/or modify\nit under the terms of the GNU General\nPublic License version 3\n\ncode"),
        ("b.c", f"{text(300)} Released under the MIT License {text(300)}"), ("c.c", text(400)),
        ("d.c", f"{text(60)}\nPermission is hereby granted, free of\ncharge, to any person obtaining a copy\nof this software\n{text(50)}"),
    ]
    got = {r.path: r.own_licence for r in licenses.scanned(spark.createDataFrame(rows, "path string, text string")).collect()}
    assert got == {"a.c": "GPL-3.0", "b.c": "MIT", "c.c": None, "d.c": "MIT"}


# 10 repeated strings
@pytest.mark.parametrize("group_bytes", [1 << 19, 2000])
def test_repeated_strings_against_brute_force(spark, small, docs, monkeypatch, group_bytes):
    monkeypatch.setattr(suffix_dedup, "GROUP_BYTES", group_bytes)
    want = dict(zip(docs.doc_id, suffix_dedup.brute_force(docs.text.tolist()), strict=True))
    got = {r.doc_id: tuple(r)[1:] for r in suffix_dedup.op10_repeated_strings(spark, small).collect()}
    assert got == want


def test_repeats_at_the_edges(spark, monkeypatch):
    monkeypatch.setattr(suffix_dedup, "GROUP_BYTES", 3000)
    rng = random.Random(4)
    text = lambda n: "".join(rng.choice("abcdefgé ") for _ in range(n))
    p = text(500)
    rows = [p[:398] + text(50), text(30) + p[:400], p[:420] + text(9), "ab" * 500, text(700), "é" * 450, p[40:] + p[40:], text(399), "", None]
    df = spark.createDataFrame([(i, t) for i, t in enumerate(rows)], "doc_id long, text string")
    got = {r.doc_id: (r.n_bytes, r.n_removed, r.n_spans, hashlib.sha256(bytes(r.kept)).hexdigest()) for r in suffix_dedup.remove_repeats(df).collect()}
    assert got == dict(enumerate(suffix_dedup.brute_force(rows)))


@given(st.lists(st.text("ab", min_size=4, max_size=14), min_size=1, max_size=6, unique=True), st.integers(2, 4))
@settings(max_examples=150, deadline=None)
def test_interval_expansion(texts, least):
    bodies = [t.encode() for t in texts]
    runs = np.array([len(b) - least + 1 for b in bodies])
    got = suffix_dedup.repeated_starts(bodies, runs, np.ones(len(bodies)), least)
    seen = Counter(b[i : i + least] for b in bodies for i in range(len(b) - least + 1))
    assert [list(g) for g in got] == [[seen[b[i : i + least]] > 1 for i in range(len(b) - least + 1)] for b in bodies]


# odd and empty tables
OPERATORS = {
    "packing": lambda d: packing.pack(d, TOKENS), "lines": line_dedup.drop_fuzzy_lines, "paragraphs": paragraphs.drop_repeated_paragraphs,
    "sketches": fingerprints.compared_versions, "media": media.payload_features, "simhash": simhash.near_groups, "keep one": simhash.keep_one,
    "mixing": mixing.schedule, "mixed": mixing.mixed_documents, "language": langid.known_language, "repeats": suffix_dedup.remove_repeats,
    "licences": lambda d: licenses.inherited(licenses.scanned(licenses.as_files(d))),
}


@pytest.mark.parametrize("name", OPERATORS)
def test_empty_table(none, name):
    assert OPERATORS[name](none).count() == 0


@pytest.mark.parametrize("name", OPERATORS)
def test_odd_table(odd, name):
    got = OPERATORS[name](odd).toPandas()
    ids = Counter(None if pd.isna(x) else int(x) for x in got["doc_id"])
    if name in ("lines", "paragraphs", "sketches", "media", "simhash", "repeats", "licences"):
        assert ids == Counter({1: 1, 2: 1, 3: 1, 4: 1, 5: 1, 6: 2, None: 1, 7: 1, 8: 1, 9: 1})
    if name == "lines":
        assert list(got.columns) == [*odd.columns, "removed_lines"]
        assert list(got.set_index("doc_id").removed_lines[2.0]) == [0]
    if name == "keep one":
        assert ids == Counter({1: 1, 2: 1, 3: 1, 5: 1, None: 1, 7: 1, 8: 1}) and list(got.columns) == odd.columns
    if name == "language":
        assert 3 not in ids and 4 not in ids and 7 not in ids and 9 not in ids and list(got.columns) == odd.columns
    if name == "repeats":
        by = got.set_index("doc_id")
        assert by.n_removed[5.0] == by.n_bytes[5.0] and by.n_removed[1.0] == 0
    if name in ("mixing", "mixed"):
        assert set(ids) == {1, 2, 3, 4, 5, 6, None, 7, 8, 9}
    if name == "packing":
        assert ids[5] > 1 and ids[3] == ids[4] == 1
