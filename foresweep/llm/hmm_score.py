"""Hidden Markov language model over words.

Words are observed as symbols of a bounded alphabet: frequent words stand for themselves, every other
word for the class of its ending (a hash of its last bytes). The probability of a word is that of its
symbol, times its share of the class: known words by their counts over the whole training part,
unknown ones together by the class's share of words seen once. These sum to one over all known
words and one unknown word per class, so the score is a probability of the whole text among texts whose unknown words
count as their classes; it says nothing of an unknown word's spelling, as the base, which has one unknown word for
all, does neither.

Training: Baum-Welch. Every iteration sends the parameters to all tasks, sums expected counts of
states, transitions and emissions over all training documents, and merges one bounded array per
task over two levels. Documents are cut into stretches for training; the distribution of states
at the start of a later stretch is learnt like that of a document's start.

Scoring is exact on whole documents: each stretch yields the product of its scaled transition
matrices, and a document's likelihood is the start vector times those products.

Counts of all training words are one aggregation of map-side sums. Words beyond the broadcast table
(of bounded size) get their counts by a join on the word.

Null and empty texts consist of the end token alone. Rows that repeat an id are each scored, and
learnt from, as documents. A null id hashes as an empty text.
"""

from __future__ import annotations

import zlib
from collections import Counter, defaultdict

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common

CLASSES, TABLE, OWN, STRETCH = 4096, 1 << 17, 1 << 15, 64
END = OWN + CLASSES
SYMBOLS = END + 1


def word_class(word: bytes) -> int:
    return zlib.crc32(word[-3:]) % CLASSES


def remainder(doc_ids, mod: int) -> list[int]:
    return [zlib.crc32(b"" if i is None else str(i).encode()) % mod for i in doc_ids]


def word_counts(docs: DataFrame, held_out) -> DataFrame:
    """(word, cls, n) over the training part: summed in each task, then by word."""

    def run(batches):
        c: Counter = Counter()
        schema = pa.schema([("word", pa.binary()), ("cls", pa.int32()), ("n", pa.int64())])

        def rows():
            return pa.RecordBatch.from_pydict({"word": list(c), "cls": [word_class(w) for w in c], "n": list(c.values())}, schema=schema)

        for b in common.slices(batches):
            for t, out in zip(common.texts(b), held_out(b.column(0).to_pylist())):
                if not out:
                    c.update(common.space_words(t))
            if len(c) > 100_000:
                yield rows()
                c.clear()
        if c:
            yield rows()

    return docs.mapInArrow(run, "word binary, cls int, n long").groupBy("word").agg(F.first("cls").alias("cls"), F.sum("n").alias("n"))


def most_frequent(counts: DataFrame, most: int) -> list[tuple[bytes, int]]:
    """At most `most` words: those whose counts are in the highest sixteenths of an octave that fit."""
    level = F.floor(F.log2("n") * 16).cast("int")
    sizes = sorted(((r.level, r.k) for r in counts.groupBy(level.alias("level")).agg(F.count("*").alias("k")).collect()), reverse=True)
    least, k = None, 0
    for at, n in sizes:
        if k + n > most:
            break
        least, k = at, k + n
    if least is None:
        return []
    found = counts.where(level >= least).select("word", "n").toArrow()
    return sorted(zip(found.column("word").to_pylist(), found.column("n").to_pylist()), key=lambda x: (-x[1], x[0]))


class Lexicon:
    """What every task needs to turn words into symbols; of bounded size."""

    def __init__(self, top: list[tuple[bytes, int]], class_n: np.ndarray, class_once: np.ndarray, n: int, v: int, end: int):
        self.n, self.v, self.end_count = n, v, end
        self.index = {w: i for i, (w, _) in enumerate(top)}
        counts = np.array([c for _, c in top], float)
        cls = np.array([word_class(w) for w, _ in top], np.int64)
        self.symbol = np.where(np.arange(len(top)) < OWN, np.arange(len(top)), OWN + cls).astype(np.uint16)
        self.unknown = np.where(class_n > 0, class_once / (class_n + 1), 1.0)
        self.known_share = np.log10(np.maximum(1 - self.unknown, 1e-300)) - np.log10(np.maximum(class_n, 1))
        self.log_unknown = np.log10(np.maximum(self.unknown, 0.5 / np.maximum(class_n + 1, 1)))
        self.base = np.log10(counts + 0.5) if len(top) else np.empty(0)
        self.share = np.where(np.arange(len(top)) < OWN, 0.0, np.log10(np.maximum(counts, 1)) + self.known_share[cls]) if len(top) else np.empty(0)
        self.log_total = float(np.log10(n + 0.5 * (v + 1))) if n else 0.0


ENCODED = "doc_id long, held_out boolean, n_tokens long, n_known long, base double, share double, symbols binary, rare array<binary>, rare_n array<int>, rare_cls array<int>"


def encode(docs: DataFrame, sent, held_out) -> DataFrame:
    names = [x.split()[0] for x in ENCODED.split(", ")]
    schema = pa.schema(list(zip(names, [pa.int64(), pa.bool_(), pa.int64(), pa.int64(), pa.float64(), pa.float64(), pa.binary(), pa.list_(pa.binary()), pa.list_(pa.int32()), pa.list_(pa.int32())])))

    def run(batches):
        lex: Lexicon = sent.value
        get = lex.index.get
        classes: dict[bytes, int] = {}
        for b in common.slices(batches):
            out = defaultdict(list)
            ids = b.column(0).to_pylist()
            for i, t, held in zip(ids, common.texts(b), held_out(ids)):
                words = common.space_words(t)
                at = np.fromiter((get(w, -1) for w in words), np.int64, len(words))
                miss = np.flatnonzero(at < 0)
                symbols = np.empty(len(words) + 1, np.uint16)
                symbols[-1] = END
                symbols[:-1] = lex.symbol[at] if len(lex.symbol) else 0
                rare = Counter()
                if len(miss):
                    if len(classes) > 100_000:
                        classes.clear()
                    for k in miss.tolist():
                        w = words[k]
                        c = classes.get(w)
                        if c is None:
                            c = classes[w] = word_class(w)
                        symbols[k] = OWN + c
                        rare[w] += 1
                hit = at[at >= 0]
                values = (i, held, len(words) + 1, len(hit) + (lex.end_count > 0), lex.base[hit].sum() + np.log10(lex.end_count + 0.5) - lex.log_total * (len(words) + 1), lex.share[hit].sum(), symbols.tobytes(), list(rare), list(rare.values()), [classes[w] for w in rare])
                for k, v in zip(names, values):
                    out[k].append(v)
            yield pa.RecordBatch.from_pydict(dict(out), schema=schema)

    return docs.mapInArrow(run, ENCODED)


class Hmm:
    """start, again: states at the start of a document and of a later stretch; emit: symbols by states."""

    def __init__(self, start, again, move, emit):
        self.start, self.again, self.move, self.emit = start, again, move, emit

    @classmethod
    def first(cls, states: int, unigram: np.ndarray, seed: int = 7) -> "Hmm":
        rng = np.random.default_rng(seed)
        move = np.full((states, states), 0.1 / max(1, states - 1))
        np.fill_diagonal(move, 0.9)
        emit = unigram[:, None] * rng.gamma(0.5, 2.0, (len(unigram), states)) + unigram[:, None] * 0.05
        flat = np.full(states, 1 / states)
        return cls(flat, flat, move / move.sum(1, keepdims=True), emit / emit.sum(0))

    @staticmethod
    def stretches(docs: list[np.ndarray]):
        """(symbols (time, stretch), lengths, whether a document starts there), the longest stretches first."""
        parts = [(d[i : i + STRETCH], i == 0) for d in docs for i in range(0, len(d), STRETCH)]
        parts.sort(key=lambda x: -len(x[0]))
        n = np.array([len(p) for p, _ in parts])
        out = np.zeros((n[0], len(parts)), np.int64)
        for k, (p, _) in enumerate(parts):
            out[: len(p), k] = p
        return out, n, np.array([f for _, f in parts])

    def counts(self, docs: list[np.ndarray], into) -> None:
        """Adds expected counts to into = [start, again, move, emit, log10 likelihood of the stretches]."""
        x, n, opens = self.stretches(docs)
        steps, width = x.shape
        live = [int((n > t).sum()) for t in range(steps)]
        k = len(self.start)
        alpha = np.empty((steps, width, k))
        scale = np.ones((steps, width))
        a = np.where(opens[:, None], self.start, self.again)
        for t in range(steps):
            m = live[t]
            a = a[:m] * self.emit[x[t, :m]]
            s = a.sum(1)
            a = a / s[:, None]
            alpha[t, :m], scale[t, :m] = a, s
            a = a @ self.move
        beta = np.ones((live[-1], k))
        move = np.zeros((k, k))
        gamma = np.empty((sum(live), k))
        flat = np.empty(sum(live), np.int64)
        at = sum(live)
        for t in range(steps - 1, -1, -1):
            m = live[t]
            if len(beta) < m:
                beta = np.concatenate([beta, np.ones((m - len(beta), k))])
            at -= m
            gamma[at : at + m] = alpha[t, :m] * beta
            flat[at : at + m] = x[t, :m]
            if t:
                b = self.emit[x[t, :m]] * beta / scale[t, :m, None]
                move += alpha[t - 1, :m].T @ b
                beta = b @ self.move.T
        gamma /= gamma.sum(1, keepdims=True)
        into[0] += gamma[:width][opens].sum(0)
        into[1] += gamma[:width][~opens].sum(0)
        into[2] += move * self.move
        for j in range(k):
            into[3][:, j] += np.bincount(flat, gamma[:, j], len(self.emit))
        into[4] += float(np.log10(scale).sum())

    def updated(self, counts, unigram: np.ndarray, weight: float = 2.0) -> "Hmm":
        """Next parameters, each smoothed towards a prior: emissions towards the corpus's symbols."""
        start, again, move, emit, _ = counts
        norm = lambda v: (v + 0.1) / (v + 0.1).sum()
        emit = emit + weight * len(unigram) ** 0.5 * unigram[:, None]
        return Hmm(norm(start), norm(again), (move + 0.1) / (move + 0.1).sum(1, keepdims=True), emit / emit.sum(0))

    def score(self, docs: list[np.ndarray]) -> np.ndarray:
        """Exact log10 likelihoods of whole documents by the scaled forward recursion."""
        parts = [(d[i : i + STRETCH], k) for k, d in enumerate(docs) for i in range(0, len(d), STRETCH)]
        order = np.argsort([-len(p) for p, _ in parts], kind="stable")
        n = np.array([len(parts[i][0]) for i in order])
        x = np.zeros((n[0], len(parts)), np.int64)
        for c, i in enumerate(order):
            x[: n[c], c] = parts[i][0]
        k = len(self.start)
        prod = np.broadcast_to(np.eye(k), (len(parts), k, k)).copy()
        log = np.zeros(len(parts))
        for t in range(len(x)):
            m = int((n > t).sum())
            p = prod[:m] * self.emit[x[t, :m]][:, None, :]
            s = p.max((1, 2))
            log[:m] += np.log10(s)
            prod[:m] = (p.reshape(m * k, k) @ self.move).reshape(m, k, k) / s[:, None, None]
        back = np.empty(len(order), np.int64)
        back[order] = np.arange(len(order))
        out = np.zeros(len(docs))
        state, doc = self.start, -1
        for i, (_, d) in enumerate(parts):
            if d != doc:
                state, doc = self.start, d
            state = state @ prod[back[i]]
            s = state.sum()
            out[d] += np.log10(s) + log[back[i]]
            state = state / s
        return out


def _docs_of(batch: pa.RecordBatch, name: str = "symbols"):
    return [np.frombuffer(x, np.uint16) for x in batch.column(name).to_pylist()]


def train(encoded: DataFrame, unigram: np.ndarray, states: int, iterations: int) -> tuple[Hmm, list[float]]:
    """The model and the training stretches' log10 likelihood before each update."""
    spark, model, history = encoded.sparkSession, Hmm.first(states, unigram), []
    part = encoded.where("not held_out").select("symbols")

    for _ in range(iterations):
        sent = spark.sparkContext.broadcast(model)

        def run(batches, sent=sent):
            m: Hmm = sent.value
            k = len(m.start)
            into = [np.zeros(k), np.zeros(k), np.zeros((k, k)), np.zeros((len(m.emit), k)), 0.0]
            for b in common.slices(batches, 512, 1):
                m.counts(_docs_of(b), into)
            yield common.partial_rows([into[0], into[1], into[2], into[3], into[4]])

        def merge(a, b):
            return [x + y for x, y in zip(a, b)]

        found = common.fan_in(part.mapInArrow(run, "g int, blob binary"), merge)
        sent.unpersist()
        if found is None:
            break
        history.append(found[4])
        model = model.updated(found, unigram)
    return model, history


def score(docs: DataFrame, states: int = 8, iterations: int = 4, mod: int = 5, out_at: int = 1, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score) of every row; rows whose
    crc32(id) mod `mod` is `out_at` are held out of everything that is learnt."""
    spark = docs.sparkSession
    docs = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    held = lambda ids: [r == out_at for r in remainder(ids, mod)]
    ends = F.count_if(F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).cast("binary")) % mod != out_at)
    n_train = docs.select("doc_id").agg(ends.alias("n")).first().n
    counts = common.saved(word_counts(docs, held), "word_counts")
    total = counts.agg(F.count("*").alias("v"), F.coalesce(F.sum("n"), F.lit(0)).alias("n")).first()
    top = most_frequent(counts, TABLE)
    class_n, class_once = np.zeros(CLASSES), np.zeros(CLASSES)
    for r in counts.groupBy("cls").agg(F.sum("n").alias("n"), F.count_if(F.col("n") == 1).alias("once")).collect():
        class_n[r.cls], class_once[r.cls] = r.n, r.once
    for w, n in top[:OWN]:  # own symbols leave their classes
        c = word_class(w)
        class_n[c] -= n
        class_once[c] -= n == 1
    n, v = total.n + n_train, total.v + (n_train > 0)
    lex = spark.sparkContext.broadcast(Lexicon(top, class_n, class_once, n, v, n_train))
    encoded = common.saved(encode(docs, lex, held).withColumn("row_id", F.monotonically_increasing_id()), "encoded")

    unigram = np.zeros(SYMBOLS)
    unigram[: len(top[:OWN])] = [c for _, c in top[:OWN]]
    unigram[OWN:END] = class_n
    unigram[END] = n_train
    unigram = (unigram + 0.5) / (unigram + 0.5).sum()
    model, _ = train(encoded, unigram, states, iterations)
    model = spark.sparkContext.broadcast(model)

    rare = encoded.select("row_id", F.explode(F.arrays_zip("rare", "rare_n", "rare_cls")).alias("r")).select("row_id", F.col("r.rare").alias("word"), F.col("r.rare_n").alias("k"), F.col("r.rare_cls").alias("c"))
    shares = spark.createDataFrame([(i, float(a), float(b)) for i, (a, b) in enumerate(zip(lex.value.known_share, lex.value.log_unknown))], "c int, known double, unknown double")
    seen = rare.join(counts.select("word", "n"), "word", "left").join(F.broadcast(shares), "c")
    seen = seen.groupBy("row_id").agg(F.sum(F.when(F.col("n").isNotNull(), F.col("k")).otherwise(0)).alias("rare_known"), F.sum(F.col("k") * F.log10(F.coalesce("n", F.lit(0)) + 0.5)).alias("rare_base"), F.sum(F.col("k") * F.when(F.col("n").isNotNull(), F.log10("n") + F.col("known")).otherwise(F.col("unknown"))).alias("rare_share"))

    def run(batches):
        for b in common.slices(batches, 512, 1):
            yield pa.RecordBatch.from_arrays([*b.columns[:-1], pa.array(model.value.score(_docs_of(b)))], [*b.schema.names[:-1], "chain"])

    plain = "doc_id long, held_out boolean, n_tokens long, n_known long, base double, share double, row_id long"
    scored = encoded.select(*[x.split()[0] for x in plain.split(", ")], "symbols").mapInArrow(run, plain + ", chain double")
    zero = lambda c: F.coalesce(c, F.lit(0))
    return scored.join(seen, "row_id", "left").select("doc_id", "held_out", "n_tokens", (F.col("n_known") + zero("rare_known")).alias("n_known"), F.lit(n).cast("long").alias("train_tokens"), (F.col("base") + zero("rare_base")).alias("base_score"), (F.col("chain") + F.col("share") + zero("rare_share")).alias("score"))


def op2_hmm_score(spark: SparkSession, sf_dir: str) -> DataFrame:
    return score(common.table(spark, sf_dir, "documents"))
