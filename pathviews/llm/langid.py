"""Language identification by a linear-chain conditional random field over words.

Every word has a label. Its emission scores come from affixes, character n-grams, the word itself and whether it stands in
a language's lexicon of frequent words; transitions between neighbouring words' labels are learned with them, on word
sequences spliced from texts of different languages, so that switches inside a text are modelled. A text's words are
labelled by forward-backward, exactly and over the whole text, and the language with the largest sum of word posteriors
is the document's. Words without a letter have even emission scores and no vote.

Training reads a bounded sample of labelled documents, whole (``SAMPLE`` a language in expectation); prediction reads
everything. Gradients are exact: word and transition marginals of the field come from one forward-backward.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pathviews.llm.common import documents, extended, mixed, remembered

#: Labelled documents a language that training uses, in expectation.
SAMPLE = 150
BUCKETS = 1 << 15
#: Words of one text that stand together in a spliced sequence.
SPAN_WORDS = 40
LEXICON = 150
EPOCHS = 4
RATE, MOVE_RATE = 0.3, 0.1
DECAY = 1e-5
#: Words whose scores a worker remembers; beyond it the memory starts afresh.
CACHE_WORDS = 400_000
#: Words whose features are worked out at a time.
SCORE_WORDS = 20_000
#: Words in one block of the chain; blocks advance side by side.
BLOCK = 128
#: Steps between rescalings, and the least emission score against the best label's, so that products stay in range.
RESCALE = 4
LEAST_SCORE = -30.0
UNKNOWN = "und"


#: Marks that are cut from both ends of a word before its features are taken.
MARKS = "!\"#$%&'()*+,-./:;<=>?@[\\]^_`{|}~\u2018\u2019\u201c\u201d\u00ab\u00bb\u00bf\u00a1\u2026\u2013\u2014"

_ODD = np.array([0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x27D4EB2F165667C5], np.uint64)


def features(words: list[str], lexicon: dict[str, int]) -> tuple[np.ndarray, np.ndarray]:
    """(feature numbers, first of each word) of lower-case words without marks: affixes of 3 and 4 characters, n-grams up to
    3 (with marks for the word's ends), the word, its lexicons. All words are worked on at once; none may be empty."""
    sizes = np.array([len(w) for w in words])
    code = np.frombuffer("".join(f"<{w}>" for w in words).encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.uint64)
    first = np.concatenate(([0], np.cumsum(sizes + 2)[:-1]))  # of the padded words
    owner = np.repeat(np.arange(len(words)), sizes + 2)
    place = np.arange(len(code)) - first[owner]
    behind = sizes[owner] + 2 - place  # characters from here to the padded word's end, this one included
    padded = np.concatenate((code, np.zeros(4, np.uint64)))

    def gram(at: np.ndarray, n: int, kind: int) -> np.ndarray:
        h = np.full(len(at), np.uint64(kind * 7919 + n))
        for i in range(n):
            h += padded[at + i] * _ODD[i]
        return mixed(h) % np.uint64(BUCKETS)

    found, who = [], []

    def add(at: np.ndarray, n: int, kind: int) -> None:
        found.append(gram(at, n, kind))
        who.append(owner[at])

    add(np.flatnonzero((place > 0) & (behind > 1)), 1, 0)
    add(np.flatnonzero(behind > 1), 2, 0)
    add(np.flatnonzero(behind > 2), 3, 0)
    for n in (3, 4):
        some = np.flatnonzero(sizes >= n)
        add(first[some] + 1, n, 1)
        add(first[some] + 1 + sizes[some] - n, n, 2)
    whole = np.add.reduceat(mixed(code + place.astype(np.uint64) * _ODD[0]), first)
    found.append(mixed(whole) % np.uint64(BUCKETS))
    who.append(np.arange(len(words)))
    masks = np.array([lexicon.get(w, 0) for w in words])
    for k in range(int(masks.max()).bit_length()):
        some = np.flatnonzero(masks >> k & 1)
        found.append(np.full(len(some), mixed(np.array([k + 1], np.uint64))[0] % np.uint64(BUCKETS)))
        who.append(some)
    joint = np.concatenate(who)
    order = np.argsort(joint, kind="stable")
    return np.concatenate(found)[order].astype(np.int64), np.searchsorted(joint[order], np.arange(len(words)))


def spoken(word: str) -> str:
    """A word's core, lower case; empty if it has no letter."""
    core = word.lower().strip(MARKS)
    return core if core.isalpha() or any(c.isalpha() for c in core) else ""


@dataclass
class Crf:
    labels: list[str]
    weights: np.ndarray  # buckets x labels
    moves: np.ndarray  # labels x labels
    opening: np.ndarray
    lexicon: dict[str, int]

    def scores(self, cores: list[str]) -> np.ndarray:
        """Emission scores of words' cores."""
        out = np.empty((len(cores), len(self.labels)))
        for i in range(0, len(cores), SCORE_WORDS):
            flat, starts = features(cores[i : i + SCORE_WORDS], self.lexicon)
            sizes = np.diff(np.append(starts, len(flat)))
            out[i : i + SCORE_WORDS] = np.add.reduceat(self.weights[flat], starts, axis=0) / np.sqrt(sizes)[:, None]
        return out


def forward_backward(emit: np.ndarray, fresh: np.ndarray, moves: np.ndarray, opening: np.ndarray, pairs: bool = False) -> np.ndarray | tuple[np.ndarray, np.ndarray]:
    """Posteriors of each word's label in many sequences end to end; ``fresh`` marks where a sequence begins. With
    ``pairs`` also the sum, over words that do not begin a sequence, of the joint posteriors with the word before.

    Exact: the chain is cut into blocks that advance side by side. A first pass multiplies each block's step matrices,
    the blocks' ends are then chained, and a second pass fills in the vectors within the blocks.
    """
    n, k = emit.shape
    if not n:
        return emit
    e = np.exp(np.maximum(emit - emit.max(axis=1, keepdims=True), LEAST_SCORE))
    t, o = np.exp(moves - moves.max()), np.exp(opening - opening.max())
    blocks = -(-n // BLOCK)
    short = blocks * BLOCK - n
    e = np.concatenate((e, np.ones((short, k)))).reshape(blocks, BLOCK, k)
    new = np.concatenate((fresh, np.ones(short, bool))).reshape(blocks, BLOCK)
    even = np.broadcast_to(o, (k, k))

    def step(i: int) -> np.ndarray:
        return np.where(new[:, i, None, None], even, t) * e[:, i, None, :]

    # products of the step matrices of each block, forward and backward, scaled as they go
    product = np.broadcast_to(np.eye(k), (blocks, k, k))
    for i in range(BLOCK):
        product = product @ step(i)
        if i % RESCALE == 0:
            product = product / product.max(axis=(1, 2), keepdims=True)
    entry = np.empty((blocks, k))
    leave = np.empty((blocks, k))
    v = np.full(k, 1 / k)
    for b in range(blocks):
        entry[b] = v
        v = v @ product[b]
        v /= v.sum()
    v = np.ones(k)
    for b in range(blocks - 1, -1, -1):
        leave[b] = v
        v = product[b] @ v
        v /= v.sum()
    ahead = np.empty((blocks, BLOCK, k))
    v = entry
    for i in range(BLOCK):
        v = np.where(new[:, i, None], o * v.sum(axis=1, keepdims=True), v @ t) * e[:, i]
        if i % RESCALE == 0:
            v = v / v.sum(axis=1, keepdims=True)
        ahead[:, i] = v
    alone = ahead.copy() if pairs else None
    onward = np.empty_like(ahead) if pairs else None  # what follows a word, its own emission included
    v = leave
    for i in range(BLOCK - 1, -1, -1):
        ahead[:, i] *= v
        w = v * e[:, i]
        if pairs:
            onward[:, i] = w
        v = np.where(new[:, i, None], (w @ o)[:, None], w @ t.T)
        if i % RESCALE == 0:
            v = v / v.sum(axis=1, keepdims=True)
    out = ahead.reshape(-1, k)[:n]
    out = out / out.sum(axis=1, keepdims=True)
    if not pairs:
        return out
    inner = np.flatnonzero(~fresh)
    joint = alone.reshape(-1, k)[inner - 1, :, None] * t * onward.reshape(-1, k)[inner, None, :]
    return out, (joint / joint.sum(axis=(1, 2), keepdims=True)).sum(axis=0)


def train(texts: list[tuple[str, str]], seed: int = 5) -> Crf:
    """A field fitted by stochastic gradient on the log-likelihood of spliced sequences; texts are (language, text)."""
    labels = sorted({lang for lang, _ in texts})
    number = {lang: i for i, lang in enumerate(labels)}
    k = len(labels)
    counts = [Counter() for _ in labels]
    for lang, text in texts:
        counts[number[lang]].update(c for w in text.split() if (c := spoken(w)))
    lexicon: dict[str, int] = {}
    for i, c in enumerate(counts):
        for w, _ in sorted(c.items(), key=lambda x: (-x[1], x[0]))[:LEXICON]:
            lexicon[w] = lexicon.get(w, 0) | 1 << i
    known: dict[str, np.ndarray] = {}
    every = sorted({w for c in counts for w in c})
    for i in range(0, len(every), SCORE_WORDS):
        part = every[i : i + SCORE_WORDS]
        flat, starts = features(part, lexicon)
        known.update(zip(part, np.split(flat, starts[1:]), strict=True))
    spans: list[tuple[int, list[np.ndarray]]] = []
    for lang, text in texts:
        words = [c for w in text.split() if (c := spoken(w))]
        for i in range(0, len(words), SPAN_WORDS):
            spans.append((number[lang], [known[w] for w in words[i : i + SPAN_WORDS]]))
    model = Crf(labels, np.zeros((BUCKETS, k)), np.zeros((k, k)), np.zeros(k), lexicon)
    if k < 2:
        return model
    rng = np.random.default_rng(seed)
    square = np.full((BUCKETS, k), 1e-6)
    moved, opened = np.full((k, k), 1e-6), np.full(k, 1e-6)
    for _ in range(EPOCHS):
        order = rng.permutation(len(spans))
        for at in range(0, len(order), 64):
            group = [spans[i] for i in order[at : at + 64]]
            words = [f for _, fs in group for f in fs]
            if not words:
                continue
            truth = np.repeat([y for y, _ in group], [len(fs) for _, fs in group])
            # a new sequence every eighth span: between them texts of different languages meet
            firsts = np.cumsum([0, *(len(fs) for _, fs in group)])[:-1]
            fresh = np.zeros(len(words), bool)
            fresh[firsts[::8][firsts[::8] < len(words)]] = True
            fresh[0] = True
            sizes = np.array([len(f) for f in words])
            flat = np.concatenate(words)
            scale = np.repeat(sizes**-0.5, sizes)
            first = np.concatenate(([0], np.cumsum(sizes)[:-1]))
            emit = np.add.reduceat(model.weights[flat] * scale[:, None], first)
            p, together = forward_backward(emit, fresh, model.moves, model.opening, pairs=True)
            miss = -p
            miss[np.arange(len(truth)), truth] += 1
            slope = np.repeat(miss, sizes, axis=0) * scale[:, None]
            touched, back = np.unique(flat, return_inverse=True)
            total = np.zeros((len(touched), k))
            np.add.at(total, back, slope)
            square[touched] += total**2
            model.weights[touched] += RATE * total / np.sqrt(square[touched]) - DECAY * model.weights[touched]
            # seen less expected transitions, and first labels
            inner = np.flatnonzero(~fresh)
            slope = -together
            np.add.at(slope, (truth[inner - 1], truth[inner]), 1)
            moved += slope**2
            model.moves += MOVE_RATE * slope / np.sqrt(moved)
            begins = np.flatnonzero(fresh)
            slope = np.bincount(truth[begins], minlength=k) - p[begins].sum(axis=0)
            opened += slope**2
            model.opening += MOVE_RATE * slope / np.sqrt(opened)
    return model


def labelled(docs: DataFrame, per_language: int = SAMPLE) -> list[tuple[str, str]]:
    """A bounded sample of (language, whole text) from documents that may be learned from: a hash of the id below a share that
    gives each language ``per_language`` documents in expectation, so rare languages are taken whole."""
    usable = docs.where("lang is not null and text is not null and doc_id is not null").where(F.expr("crc32(cast(cast(doc_id as string) as binary)) % 3 <> 1"))
    counts = {r["lang"]: r["n"] for r in usable.groupBy("lang").agg(F.count("*").alias("n")).collect()}  # one row a language
    share = F.lit(0.0)
    for lang, n in sorted(counts.items()):
        share = F.when(F.col("lang") == lang, F.lit(per_language / n)).otherwise(share)
    chosen = usable.where(F.pmod(F.xxhash64(F.lit(11), "doc_id"), F.lit(1_000_003)) / 1_000_003.0 < share)
    return sorted((r["lang"], r["text"]) for r in chosen.select("lang", "text").collect())


class Scored:
    """Emission scores of the words that a worker has met, by raw word and by core, within a bound."""

    def __init__(self, model: Crf):
        self.model = model
        self.clear()

    def clear(self) -> None:
        self.number: dict[str, int] = {}
        self.cores: dict[str, int] = {"": 0}  # row 0: no letter, even scores, no vote
        self.table = np.zeros((1 << 14, len(self.model.labels)))
        self.votes = np.zeros(1 << 14, bool)

    def learn(self, texts: list[list[str]]) -> None:
        new = {w for words in texts for w in words if w not in self.number}
        if len(self.number) + len(new) > CACHE_WORDS:
            self.clear()
            new = {w for words in texts for w in words}
        cores: dict[str, int] = {}
        first = len(self.cores)
        for w in new:
            core = spoken(w)
            at = self.cores.get(core)
            if at is None:
                at = cores[core] = self.cores[core] = first + len(cores)
            self.number[w] = at
        if cores:
            need = first + len(cores)
            while need > len(self.table):
                self.table = np.concatenate((self.table, np.zeros_like(self.table)))
                self.votes = np.concatenate((self.votes, np.zeros_like(self.votes)))
            self.table[first:need] = self.model.scores(list(cores))
            self.votes[first:need] = True


def scored(model: Crf) -> Scored:
    """The memory of this model in this worker; it lasts from task to task."""
    memory = remembered("language", lambda: Scored(model))
    if memory.model is not model:
        memory.model = model
        memory.clear()
    return memory


def predictions(docs: DataFrame, model: Crf, id_col: str = "doc_id", text: str = "text", keep: list[str] | None = None, prefix: str = "") -> DataFrame:
    """Each row's id, predicted language, score (mean posterior of that language over its words with letters), and the
    share of words in each language as ``mix``.

    A null text, or one without a letter, is ``und`` with score 0. Texts are labelled whole, whatever their length. Only
    id and text are read; repeated rows are repeated.
    """
    keep = [id_col] if keep is None else keep  # columns to carry along; ``prefix`` keeps the new names apart from theirs
    schema = extended(docs.select(*keep), f"{prefix}lang_pred string, {prefix}score double, {prefix}mix map<string,double>")
    k = len(model.labels)
    shared = docs.sparkSession.sparkContext.broadcast(model)  # buckets x labels numbers and a short lexicon

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared.value
        memory = scored(m)
        for batch in batches:
            column = batch.column(text)
            langs: list[str] = []
            scores: list[float] = []
            mixes: list[list] = []
            row = 0
            while row < len(column):
                codes, bounds = [], [0]
                texts = []
                while row < len(column) and bounds[-1] < 200_000:
                    words = (column[row].as_py() or "").split()
                    texts.append(words)
                    bounds.append(bounds[-1] + len(words))
                    row += 1
                memory.learn(texts)
                number, table, votes = memory.number, memory.table, memory.votes
                codes = [np.fromiter(map(number.__getitem__, words), np.int64, len(words)) for words in texts]
                code = np.concatenate(codes)
                fresh = np.zeros(len(code), bool)
                fresh[[b for b in bounds[:-1] if b < len(code)]] = True
                p = forward_backward(table[code], fresh, m.moves, m.opening) * votes[code][:, None]
                sums = np.concatenate((np.zeros((1, k)), np.cumsum(p, axis=0)))
                heard = np.concatenate(([0], np.cumsum(votes[code])))
                for a, b in zip(bounds[:-1], bounds[1:], strict=True):
                    n = heard[b] - heard[a]
                    if not n:
                        langs.append(UNKNOWN)
                        scores.append(0.0)
                        mixes.append([])
                        continue
                    mean = np.clip((sums[b] - sums[a]) / n, 0, 1)
                    best = int(mean.argmax())
                    langs.append(m.labels[best])
                    scores.append(float(mean[best]))
                    mixes.append([(lang, round(float(x), 4)) for lang, x in zip(m.labels, mean, strict=True) if x >= 0.005])
            out = [*(batch.column(c) for c in keep), pa.array(langs, pa.string()), pa.array(scores, pa.float64()), pa.array(mixes, pa.map_(pa.string(), pa.float64()))]
            yield pa.RecordBatch.from_arrays(out, names=schema.fieldNames())

    return docs.select(*dict.fromkeys([*keep, text])).mapInArrow(work, schema)


def held_out(id_col: str = "doc_id") -> F.Column:
    return F.coalesce(F.expr(f"crc32(cast(cast({id_col} as string) as binary)) % 3 = 1"), F.lit(False))


def op8_language_crf(spark: SparkSession, sf_dir: str) -> DataFrame:
    model = train(labelled(documents(spark, sf_dir, "doc_id", "lang", "text")))
    found = predictions(documents(spark, sf_dir, "doc_id", "text"), model)
    return found.select("doc_id", held_out().alias("held_out"), "lang_pred", "score", "mix")


def known_language(docs: DataFrame, least_score: float = 0.5) -> DataFrame:
    """The documents whose language is recognised: rejected are texts that are null, have no letter, or have no language
    with a mean word posterior of ``least_score``. Columns stay as they are; trained on the documents themselves."""
    model = train(labelled(docs.select("doc_id", "lang", "text")))
    found = predictions(docs, model, keep=docs.columns, prefix="_found_")
    return found.where((F.col("_found_lang_pred") != UNKNOWN) & (F.col("_found_score") >= least_score)).select(*docs.columns)
