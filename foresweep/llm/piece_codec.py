"""SentencePiece models on the tokenizers library: encode, decode, and fast token counts.

The model file is read as a protocol buffer by hand; from it the normaliser, the blank marker, the
merge ranks or unigram scores and the byte fallback are rebuilt for the tokenizers library.

Texts are cut before encoding wherever no piece of the vocabulary can reach across: a piece never
has a marker behind another character, and never holds a line feed, which is checked on the
vocabulary. So encoding the parts gives what encoding the whole text gives, and parts repeat.

Null and empty texts have no tokens; repeated rows give repeated results; other columns are ignored.
"""

from __future__ import annotations

import re
import struct
import uuid
from functools import lru_cache
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common

MARK = "▁"
MARK_BYTES = MARK.encode()
#: A part is a run of blanks, or a line feed, and what follows up to the next blank or line feed.
PARTS = re.compile(rb" +[^ \n]*|\n[^ \n]*")
NORMAL, UNKNOWN, CONTROL, USER, UNUSED, BYTE = 1, 2, 3, 4, 5, 6


def _fields(buf: bytes):
    """(number, value) of each field of a protocol buffer message."""
    at, end = 0, len(buf)

    def varint():
        nonlocal at
        out = shift = 0
        while True:
            b = buf[at]
            at += 1
            out |= (b & 127) << shift
            if b < 128:
                return out
            shift += 7

    while at < end:
        tag = varint()
        kind = tag & 7
        if kind == 0:
            yield tag >> 3, varint()
        elif kind == 2:
            n = varint()
            yield tag >> 3, buf[at : at + n]
            at += n
        elif kind in (1, 5):
            n = 8 if kind == 1 else 4
            yield tag >> 3, buf[at : at + n]
            at += n
        else:
            raise ValueError(f"wire type {kind} in a model file")


class Model:
    """What a .model file says."""

    def __init__(self, data: bytes):
        self.pieces: list[tuple[str, float, int]] = []
        trainer, norm = {}, {}
        for number, value in _fields(data):
            if number == 1:
                f = dict(_fields(value))
                self.pieces.append((f.get(1, b"").decode(), struct.unpack("<f", f[2])[0] if 2 in f else 0.0, f.get(3, NORMAL)))
            elif number == 2:
                trainer = dict(_fields(value))
            elif number == 3:
                norm = dict(_fields(value))
        self.kind = {1: "unigram", 2: "bpe"}.get(trainer.get(3, 1))
        if self.kind is None:
            raise ValueError("only unigram and BPE models are supported")
        if trainer.get(24):
            raise ValueError("models with the marker as a suffix aren't supported")
        self.charsmap = norm.get(2, b"")
        self.dummy_prefix = bool(norm.get(3, 1))
        self.squeeze = bool(norm.get(4, 1))
        self.escape = bool(norm.get(5, 1))
        self.byte_fallback = bool(trainer.get(35, 0))
        self.unk_id = next((i for i, p in enumerate(self.pieces) if p[2] == UNKNOWN), 0)

    def cuts_are_safe(self) -> bool:
        """No ordinary piece reaches from another character to a marker, or holds a line feed; nothing rewrites the text first."""
        return self.kind == "bpe" and self.dummy_prefix and self.escape and not self.squeeze and not self.charsmap and not any(k in (NORMAL, USER, UNUSED) and (MARK in p.lstrip(MARK) or "\n" in p or " " in p or k == USER) for p, _, k in self.pieces)


def build(model: Model, bare: bool = False):
    """The same tokenizer for the tokenizers library; bare: without normaliser and cuts, for parts that went through them."""
    from tokenizers import Regex, Tokenizer, decoders, models, normalizers, pre_tokenizers

    vocab = {p: i for i, (p, _, _) in enumerate(model.pieces)}
    if model.kind == "bpe":
        score = {p: s for p, s, k in model.pieces if k in (NORMAL, USER, UNUSED)}
        merges = []
        for p, s in score.items():
            pairs = [(p[:i], p[i:]) for i in range(1, len(p)) if p[:i] in score and p[i:] in score]
            merges += [(-s, vocab[p], vocab[a], vocab[b], a, b) for a, b in pairs]
        merges.sort()
        core = models.BPE(vocab, [(a, b) for *_, a, b in merges], unk_token=model.pieces[model.unk_id][0], fuse_unk=True, byte_fallback=model.byte_fallback, cache_capacity=10_000)
    else:
        core = models.Unigram([(p, s) for p, s, _ in model.pieces], model.unk_id, model.byte_fallback)
    tok = Tokenizer(core)
    if bare:
        return tok
    steps = []
    if model.charsmap:
        steps.append(normalizers.Precompiled(model.charsmap))
    if model.squeeze:
        steps += [normalizers.Replace(Regex(" {2,}"), " "), normalizers.Strip()]
    if model.dummy_prefix:
        steps.append(normalizers.Prepend(MARK))
    if model.escape:
        steps.append(normalizers.Replace(" ", MARK))
    tok.normalizer = normalizers.Sequence(steps)
    if model.cuts_are_safe():
        tok.pre_tokenizer = pre_tokenizers.Split(Regex(f"{MARK}+[^{MARK}\\n]*|\\n|[^{MARK}\\n]+"), "removed", invert=True)
    out = [decoders.Replace(MARK, " "), decoders.ByteFallback(), decoders.Fuse()]
    if model.dummy_prefix:
        out.append(decoders.Strip(" ", 1, 0))
    tok.decoder = decoders.Sequence(out)
    return tok


class Codec:
    """Encodes and decodes with a worker's cache of parts, whose size is bounded."""

    MOST, LONGEST = 200_000, 64

    def __init__(self, path: str, threads: int = 2):
        import os

        # each thread of the library keeps its own memory, so as many as a task has use for
        os.environ.setdefault("RAYON_NUM_THREADS", str(threads))
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "true" if threads > 1 else "false")
        with open(path, "rb") as f:
            self.model = Model(f.read())
        self.tok = build(self.model)
        self.by_part = self.model.cuts_are_safe()
        self.cache: dict[bytes, np.ndarray] = {}
        self.surface = [self._bytes(p, k) for p, _, k in self.model.pieces]
        self.bare = build(self.model, True)

    @staticmethod
    def _bytes(piece: str, kind: int) -> bytes:
        if kind == BYTE:
            return bytes([int(piece[3:5], 16)])
        return b" \xe2\x81\x87 " if kind == UNKNOWN else b"" if kind == CONTROL else piece.replace(MARK, " ").encode()

    def whole(self, texts: list[str]) -> list[np.ndarray]:
        """Each text by the library alone, in one multithreaded batch."""
        return [np.array(e.ids, np.int32) for e in self.tok.encode_batch_fast(texts, add_special_tokens=False)]

    def _encode_parts(self, parts: list[bytes]) -> list[np.ndarray]:
        """Parts as they stand inside a text; the marker that starts all but those with a line feed isn't written in them."""
        found = self.bare.encode_batch_fast([("" if p[:1] == b"\n" else MARK) + p.decode("utf-8", "replace").replace(" ", MARK) for p in parts], add_special_tokens=False)
        return [np.array(e.ids, np.int32) for e in found]

    def lookup(self, parts: set[bytes], keep) -> dict:
        """keep(ids) of each part, through the cache."""
        if len(self.cache) > self.MOST:
            self.cache.clear()
        new = [p for p in parts if p not in self.cache]
        extra = {}
        for at in range(0, len(new), 8_000):
            some = new[at : at + 8_000]
            for p, ids in zip(some, self._encode_parts(some)):
                (self.cache if len(p) <= self.LONGEST else extra)[p] = keep(ids)
        return extra

    @staticmethod
    def cut(text: bytes) -> list[bytes]:
        """The parts, without the one marker that starts the text or stands for a part's first blank."""
        if not text:
            return []
        text = text.replace(MARK_BYTES, b" ")
        spaced = text.replace(b"\n", b" \n")
        if b"  " not in spaced and spaced[:1] != b" " and spaced[-1:] != b" ":
            return spaced.split(b" ")
        return [p[1:] if p[:1] == b" " else p for p in PARTS.findall(b" " + text)]

    def encode(self, texts: list[bytes]) -> list[np.ndarray]:
        if not self.by_part:
            return self.whole([t.decode("utf-8", "replace") for t in texts])
        cuts = [self.cut(t) for t in texts]
        extra = self.lookup(set(chain.from_iterable(cuts)), lambda ids: ids.tobytes())
        get = self.cache.__getitem__ if not extra else lambda p: self.cache[p] if p in self.cache else extra[p]
        return [np.frombuffer(b"".join(map(get, c)), np.int32) for c in cuts]

    def decode(self, ids: np.ndarray) -> bytes:
        """The text that ids stand for. Ids outside the vocabulary raise IndexError."""
        out = b"".join(map(self.surface.__getitem__, ids.tolist()))
        return out[1:] if self.model.dummy_prefix and out[:1] == b" " else out

    def verify(self, texts: list[str], other) -> int:
        """How many of the texts get other ids here than from other(texts), the model's own library."""
        return sum(list(a) != list(b) for a, b in zip(self.encode([t.encode() for t in texts]), other(texts)))


@lru_cache(2)
def codec(path: str) -> Codec:
    """One for each worker process."""
    return Codec(path)


def encode(docs: DataFrame, path: str, id_col: str = "doc_id", text_col: str = "text", columns: tuple[str, ...] = ()) -> DataFrame:
    """Token ids of every whole text and whether they decode to it again.

    Adds n_tokens int, ids array<int>, round_trip boolean to id_col and the columns named. A text
    that isn't valid UTF-8, or that the model's normaliser changes, has round_trip false."""
    src = docs.select(id_col, *columns, F.col(text_col).cast("string").alias("text") if text_col not in columns else F.lit(None).cast("string").alias("_none"))
    name = "text" if text_col not in columns else text_col
    keep = [id_col, *columns]
    schema = ", ".join([*(f"`{c}` {src.schema[c].dataType.simpleString()}" for c in keep), "n_tokens int, ids array<int>, round_trip boolean"])

    def run(batches):
        c = codec(path)
        for b in common.slices(batches, 512):
            raw = common.texts(b, name)
            ids = c.encode(raw)
            sizes = np.array([len(x) for x in ids], np.int32)
            flat = np.concatenate(ids) if ids else np.empty(0, np.int32)
            offsets = np.concatenate([[0], np.cumsum(sizes)]).astype(np.int32)
            arrays = [b.column(k) for k in keep] + [pa.array(sizes), pa.ListArray.from_arrays(pa.array(offsets), pa.array(flat)), pa.array([c.decode(x) == t for x, t in zip(ids, raw)])]
            yield pa.RecordBatch.from_arrays(arrays, [*keep, "n_tokens", "ids", "round_trip"])

    return src.mapInArrow(run, schema)


def decode(encoded: DataFrame, path: str, id_col: str = "doc_id", ids_col: str = "ids") -> DataFrame:
    """id_col and text: what the ids stand for; null ids give null."""

    def run(batches):
        c = codec(path)
        for b in common.slices(batches, 512):
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([None if x is None else c.decode(np.array(x, np.int32)).decode("utf-8", "replace") for x in b.column(1).to_pylist()], pa.string())], [id_col, "text"])

    return encoded.select(id_col, ids_col).mapInArrow(run, f"`{id_col}` {encoded.schema[id_col].dataType.simpleString()}, text string")


def parity(docs: DataFrame, path: str, text_col: str = "text") -> DataFrame:
    """One row: texts compared and texts whose ids differ from those of the sentencepiece library, over all rows."""

    def run(batches):
        import sentencepiece

        c, own = codec(path), sentencepiece.SentencePieceProcessor(model_file=path)
        for b in common.slices(batches, 256):
            t = [x or "" for x in b.column("text").to_pylist()]
            yield pa.RecordBatch.from_pydict({"n": [len(t)], "bad": [c.verify(t, lambda x: own.encode(x, num_threads=1))]}, schema=pa.schema([("n", pa.int64()), ("bad", pa.int64())]))

    return docs.select(F.col(text_col).cast("string").alias("text")).mapInArrow(run, "n long, bad long").agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n"), F.coalesce(F.sum("bad"), F.lit(0)).alias("bad"))


@lru_cache(1)
def _worker_counts(token: str) -> dict[bytes, int]:
    """What a worker process knows of the parts of one job, for all of its tasks."""
    return {}


def count_tokens(docs: DataFrame, path: str, limit: int = 4096, table_size: int = 65_536, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id_col, n_bytes, n_tokens, over_limit) of every whole text, without a shuffle of parts.

    Tier one is a broadcast table of at most `table_size` frequent parts (at most LONGEST bytes each)
    and their token counts, found by bounded counters over all texts; it changes speed only. Tier two
    is each worker's cache, filled by encoding what tier one lacks, itself bounded."""
    spark: SparkSession = docs.sparkSession
    src = docs.select(F.col(id_col), F.col(text_col).cast("string").alias("text"))
    c = codec(path)
    tier = {}
    if c.by_part:
        c_cut = Codec.cut
        cut = lambda b: chain.from_iterable(c_cut(t) for t in common.texts(b))
        words = [w for w, _ in common.frequent_terms(src.select("text"), cut, 4096, table_size) if len(w) <= Codec.LONGEST]
        tier = {w: len(x) for w, x in zip(words, c._encode_parts(words))}
    sent = spark.sparkContext.broadcast(tier)

    token = uuid.uuid4().hex

    def run(batches):
        c, first, second = codec(path), sent.value, _worker_counts(token)
        if not second:
            second.update(first)
        for b in common.slices(batches):
            raw = common.texts(b)
            if not c.by_part:
                n = [len(x) for x in c.encode(raw)]
            else:
                cuts = [c.cut(t) for t in raw]
                if len(second) > len(first) + Codec.MOST:
                    second.clear()
                    second.update(first)
                misses = list(set(chain.from_iterable(cuts)).difference(second))
                spare = {}
                for at in range(0, len(misses), 8_000):
                    some = misses[at : at + 8_000]
                    for p, ids in zip(some, c._encode_parts(some)):
                        (second if len(p) <= Codec.LONGEST else spare)[p] = len(ids)
                get = second.__getitem__ if not spare else lambda p, s=second, e=spare: s[p] if p in s else e[p]
                n = [sum(map(get, x)) for x in cuts]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([len(t) for t in raw], pa.int64()), pa.array(n, pa.int64()), pa.array([x > limit for x in n])], [id_col, "n_bytes", "n_tokens", "over_limit"])

    return src.mapInArrow(run, f"`{id_col}` {src.schema[id_col].dataType.simpleString()}, n_bytes long, n_tokens long, over_limit boolean")


def model_path(name: str = "piece_bpe_32k.model") -> str:
    from foresweep import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_piece_codec(spark: SparkSession, sf_dir: str) -> DataFrame:
    return encode(common.table(spark, sf_dir, "documents"), model_path())


def op7_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return count_tokens(common.table(spark, sf_dir, "documents"), model_path())
