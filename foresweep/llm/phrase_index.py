"""Positional inverted index over documents, partitioned by document, and benchmark decontamination.

The index is cut into segments of whole documents, as search engines shard theirs: each segment is a
row with its documents, a directory of all of its terms, and for each term its positions in rising order. It
is written once to the shared folder and serves any number of searches. A search runs in every segment by
itself, so no posting crosses the network: a phrase starts from the list of its rarest term in the segment
and is intersected, rarest first, with the lists of the other terms shifted by their offsets. Phrases go out
in batches of bounded size, filed under the term that the fewest phrases of the batch have, and a segment looks
only at those filed under its own terms, and of these only at those of which it has every term.

Words are runs of letters, digits and non-ASCII characters, lower-cased (A-Z). Null and empty texts
have no words; every row is a document by itself, also those that repeat an id or have none, however
many batches of phrases there are; items without words, or with a null id, match nothing. Texts and items are
read by name, so that other columns don't matter; empty tables give no hits.
"""

from __future__ import annotations

import hashlib
from collections import defaultdict

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common

#: Lower-cases A-Z and blanks out every ASCII character that is neither a letter nor a digit.
WORD_BYTES = bytes(c + 32 if 65 <= c <= 90 else c if c >= 128 or 48 <= c <= 57 or 97 <= c <= 122 else 32 for c in range(256))

SEGMENT = "segment long, doc_ids array<long>, starts array<long>, terms array<binary>, counts array<int>, gaps binary"


def words_of(text: bytes) -> list[bytes]:
    return text.translate(WORD_BYTES).split()


def word_runs(text: bytes, size: int = 1 << 20):
    """The words of a text, some at a time, so that a very long text is never held as words at once."""
    text = text.translate(WORD_BYTES)
    at = 0
    while len(text) - at > size:
        end = text.rfind(b" ", at, at + size)
        end = end if end > at else text.find(b" ", at + size)
        if end < 0:
            break
        yield text[at:end].split()
        at = end
    yield text[at:].split() if at else text.split()


class Segment:
    """Postings of some whole documents. Positions run through all of them; gaps of 1 lie between documents."""

    def __init__(self, doc_ids, starts, terms, counts, positions):
        self.doc_ids, self.starts = doc_ids, np.asarray(starts, np.int64)
        ends = np.cumsum(counts)
        self.lists = {t: (e - c, e) for t, c, e in zip(terms, counts, ends)}
        self.positions = positions

    @staticmethod
    def build(doc_ids: list, docs: list[np.ndarray], ids: dict[bytes, int]) -> dict:
        """A segment as a row, from documents whose words are numbered by ids."""
        sizes = np.array([len(d) for d in docs], np.int64)
        starts = np.concatenate([[0], np.cumsum(sizes + 1)]).astype(np.int64)
        term = np.concatenate(docs or [np.empty(0, np.int32)])
        order = np.argsort(term, kind="stable")
        at = (np.arange(len(term)) + np.repeat(np.arange(len(docs)), sizes))[order]  # one gap behind each document
        counts = np.bincount(term, minlength=len(ids))
        first = np.cumsum(counts) - counts
        gaps = np.diff(at, prepend=0)
        gaps[first[counts > 0]] = at[first[counts > 0]]
        return {"doc_ids": doc_ids, "starts": starts.tolist(), "terms": list(ids), "counts": counts.astype(np.int32).tolist(), "gaps": gaps.astype(np.int32).tobytes()}

    @classmethod
    def load(cls, row: dict) -> "Segment":
        counts = np.array(row["counts"], np.int64)
        gaps = np.frombuffer(row["gaps"], np.int32).astype(np.int64)
        total = np.cumsum(gaps)
        ends = np.cumsum(counts)
        before = np.r_[0, total[ends[:-1] - 1]] if len(counts) else np.empty(0, np.int64)
        return cls(row["doc_ids"], row["starts"], row["terms"], counts, total - np.repeat(before, counts))

    def list_of(self, term: bytes) -> np.ndarray:
        a, b = self.lists.get(term, (0, 0))
        return self.positions[a:b]

    def phrase(self, words) -> np.ndarray:
        """Positions at which the words stand one behind the other."""
        by_offset = sorted(((lambda x: (x[1] - x[0], i))(self.lists.get(w, (0, 0))), w) for i, w in enumerate(words))
        (n, first), rarest = by_offset[0]
        if not n:
            return np.empty(0, np.int64)
        found = self.list_of(rarest) - first
        for (_, i), w in by_offset[1:]:
            if not len(found):
                break
            got = self.list_of(w)
            where = np.searchsorted(got, found + i)
            where[where == len(got)] = 0
            found = found[got[where] == found + i]
        return found

    def near(self, words, span: int) -> np.ndarray:
        """Positions of the rarest word around which every word stands within `span` positions on either side, in the same document."""
        distinct = sorted(set(words), key=lambda w: (len(self.list_of(w)), w))
        found = self.list_of(distinct[0])
        doc = lambda p: np.searchsorted(self.starts, p, "right")
        for w in distinct[1:]:
            got = self.list_of(w)
            if not len(found) or not len(got):
                return np.empty(0, np.int64)
            i = np.searchsorted(got, found)
            below, above = got[np.maximum(i - 1, 0)], got[np.minimum(i, len(got) - 1)]
            ok = np.zeros(len(found), bool)
            for p in (below, above):
                ok |= (np.abs(p - found) <= span) & (doc(p) == doc(found))
            found = found[ok]
        return found


def build(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", segment_mb: int = 4) -> DataFrame:
    """Segments of about segment_mb of text (or of one longer document), with the postings of all of their terms; written
    to the shared folder."""
    schema = pa.schema([("doc_ids", pa.list_(pa.int64())), ("starts", pa.list_(pa.int64())), ("terms", pa.list_(pa.binary())), ("counts", pa.list_(pa.int32())), ("gaps", pa.binary())])

    def run(batches):
        ids, held, size, terms = [], [], 0, {}

        def out():
            return pa.RecordBatch.from_pydict({k: [v] for k, v in Segment.build(ids, held, terms).items()}, schema=schema)

        for b in common.slices(batches, 64, 1):
            for i, t in zip(b.column(0).to_pylist(), common.texts(b)):
                parts = []
                for words in word_runs(t):
                    for w in set(words).difference(terms):
                        terms[w] = len(terms)
                    parts.append(np.fromiter(map(terms.__getitem__, words), np.int32, len(words)))
                ids.append(i)
                held.append(parts[0] if len(parts) == 1 else np.concatenate(parts))
                size += len(t)
                if size >= segment_mb << 20:
                    yield out()
                    ids, held, size, terms = [], [], 0, {}
        if ids:
            yield out()

    found = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(run, SEGMENT.partition(", ")[2])
    return common.saved(found.withColumn("segment", F.monotonically_increasing_id()).select(*(c.split()[0] for c in SEGMENT.split(", "))), "postings", True)


def _segments(batches):
    for b in batches:
        for i in range(b.num_rows):
            yield b.column("segment")[i].as_py(), Segment.load({k: b.column(k)[i].as_py() for k in ("doc_ids", "starts", "terms", "counts", "gaps")})


class Filed:
    """Phrases of one batch under the term of each that the fewest of them have."""

    def __init__(self, phrases: list[tuple[tuple[bytes, ...], object]]):
        self.phrases = [p for p in phrases if p[0]]
        self.terms: dict[bytes, int] = {}
        words = [np.array([self.terms.setdefault(w, len(self.terms)) for w in p], np.int32) for p, _ in self.phrases]
        sizes = np.array([len(w) for w in words], np.int64)
        self.flat = np.concatenate(words or [np.empty(0, np.int32)])
        self.starts = np.concatenate([[0], np.cumsum(sizes)]).astype(np.int64)
        have = np.bincount(np.concatenate([np.unique(w) for w in words] or [np.empty(0, np.int64)]).astype(np.int64), minlength=len(self.terms))
        key = np.array([w[np.argmin(have[w])] for w in words], np.int64)
        self.order = np.argsort(key, kind="stable")
        self.first = np.searchsorted(key[self.order], np.arange(len(self.terms) + 1))

    def possible(self, seg: Segment):
        """Phrases all of whose terms the segment has."""
        there = np.zeros(len(self.terms), bool)
        mine = [i for i in map(self.terms.get, seg.lists.keys() & self.terms.keys())]
        there[mine] = True
        for i in mine:
            for p in self.order[self.first[i] : self.first[i + 1]].tolist():
                if there[self.flat[self.starts[p] : self.starts[p + 1]]].all():
                    yield self.phrases[p]


def search(index: DataFrame, phrases: list[tuple[int, list[bytes]]], span: int | None = None) -> DataFrame:
    """(phrase_id, doc_id, position in words) of every exact match, or with a span of every proximity match."""
    sent = index.sparkSession.sparkContext.broadcast(Filed([(tuple(w), i) for i, w in phrases]))

    def run(batches):
        for _, seg in _segments(batches):
            out = defaultdict(list)
            for words, i in sent.value.possible(seg):
                for p in (seg.phrase(words) if span is None else seg.near(words, span)).tolist():
                    d = int(np.searchsorted(seg.starts, p, "right")) - 1
                    out["phrase_id"].append(i)
                    out["doc_id"].append(seg.doc_ids[d])
                    out["position"].append(p - int(seg.starts[d]))
            if out:
                yield pa.RecordBatch.from_pydict(dict(out), schema=pa.schema([("phrase_id", pa.int64()), ("doc_id", pa.int64()), ("position", pa.int64())]))

    return index.mapInArrow(run, "phrase_id long, doc_id long, position long")


RESULT = "doc_id long, n_words long, n_hit long, n_items long, items_sha256 string, contaminated boolean, items array<long>"


FOUND = "segment long, row int, doc_id long, n_words long, items array<long>, marks binary"


def item_batches(items: DataFrame, item_col: str, item_text: str, item_mb: int):
    """Lists of (id, words) of at most item_mb of text each (or of one longer item), one list at a time."""
    some, size = [], 0
    for r in items.select(F.col(item_col).cast("long").alias("i"), F.col(item_text).cast("string").alias("t")).where("t is not null and i is not null").toLocalIterator():
        if some and size + len(r.t) > item_mb << 20:
            yield some
            some, size = [], 0
        some.append((r.i, words_of(r.t.encode())))
        size += len(r.t)
    yield some


def decontaminate(docs: DataFrame, items: DataFrame, width: int = 13, share: int = 20, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text: str = "text", item_mb: int = 16) -> DataFrame:
    """For each document the words inside occurrences of any window of `width` consecutive item words.

    contaminated: share * n_hit >= n_words, with a hit. The index is written once; items pass through the driver
    in batches of at most item_mb of text, and each batch is searched for, and let go, before the next is read.
    The hits of several batches meet by the row that a document is in the index."""
    spark = docs.sparkSession
    index = build(docs, id_col, text_col)
    parts = []
    for some in item_batches(items, item_col, item_text, item_mb):
        windows = defaultdict(set)
        for i, words in some:
            for at in range(max(1, len(words) - width + 1) if words else 0):
                windows[tuple(words[at : at + width])].add(i)
        sent = spark.sparkContext.broadcast(Filed(list(windows.items())))
        parts.append(common.saved(index.mapInArrow(_hits(sent, bool(parts)), FOUND), "phrase_hits"))
        sent.destroy()
    common.dropped(index)
    found = parts[0]
    if len(parts) > 1:
        whole = parts[0]
        for p in parts[1:]:
            whole = whole.unionByName(p)
        found = whole.groupBy("segment", "row").agg(F.first("doc_id").alias("doc_id"), F.first("n_words").alias("n_words"), F.array_distinct(F.flatten(F.collect_list("items"))).alias("items"), F.collect_list("marks").alias("all_marks"))
        schema = pa.schema([("doc_id", pa.int64()), ("n_words", pa.int64()), ("items", pa.list_(pa.int64())), ("marks", pa.binary())])

        def merged(batches):
            for b in common.slices(batches, 512, 4):
                marks = [_any(m, n) for m, n in zip(b.column("all_marks").to_pylist(), b.column("n_words").to_pylist())]
                yield pa.RecordBatch.from_arrays([b.column("doc_id"), b.column("n_words"), b.column("items").cast(pa.list_(pa.int64())), pa.array(marks, pa.binary())], schema=schema)

        found = found.select("doc_id", "n_words", "items", "all_marks").mapInArrow(merged, "doc_id long, n_words long, items array<long>, marks binary")

    def counted(batches):
        for b in common.slices(batches, 4096, 4):
            n_words, lists = b.column("n_words").to_pylist(), [sorted(x) for x in b.column("items").to_pylist()]
            hits = [int.from_bytes(m, "big").bit_count() for m in b.column("marks").to_pylist()]
            yield pa.RecordBatch.from_arrays(
                [b.column("doc_id"), pa.array(n_words, pa.int64()), pa.array(hits, pa.int64()), pa.array(map(len, lists), pa.int64()), pa.array(map(digest, lists), pa.string()), pa.array([h > 0 and share * h >= n for h, n in zip(hits, n_words)], pa.bool_()), pa.array(lists, pa.list_(pa.int64()))],
                [x.split()[0] for x in RESULT.split(", ")],
            )

    return found.select("doc_id", "n_words", "items", "marks").mapInArrow(counted, RESULT)


def _any(marks: list[bytes], n: int) -> bytes:
    """Bits that are set in any of the masks."""
    out = 0
    for m in marks:
        out |= int.from_bytes(m, "big")
    return out.to_bytes((n + 7) // 8, "big") if out else b""


def _hits(sent, only_hits: bool):
    """Rows of FOUND: of all documents, or of those with hits."""
    schema = pa.schema([("segment", pa.int64()), ("row", pa.int32()), ("doc_id", pa.int64()), ("n_words", pa.int64()), ("items", pa.list_(pa.int64())), ("marks", pa.binary())])

    def run(batches):
        for number, seg in _segments(batches):
            edge, items = {}, defaultdict(set)
            for words, ids in sent.value.possible(seg):
                for p in seg.phrase(words).tolist():
                    d = int(np.searchsorted(seg.starts, p, "right")) - 1
                    items[d] |= ids
                    edge.setdefault(d, []).append((p - int(seg.starts[d]), len(words)))
            sizes = np.diff(seg.starts) - 1
            marks = {}
            for d, spans in edge.items():
                bits = np.zeros(int(sizes[d]), bool)
                for p, n in spans:
                    bits[p : p + n] = True
                marks[d] = np.packbits(bits).tobytes()
            rows = sorted(items) if only_hits else range(len(sizes))
            yield pa.RecordBatch.from_pydict({"segment": [number] * len(rows), "row": list(rows), "doc_id": [seg.doc_ids[d] for d in rows], "n_words": [int(sizes[d]) for d in rows], "items": [sorted(items.get(d, ())) for d in rows], "marks": [marks.get(d, b"") for d in rows]}, schema=schema)

    return run


def digest(items: list[int]) -> str:
    return hashlib.sha256(",".join(sorted(map(str, items))).encode()).hexdigest()


def op5_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate(common.table(spark, sf_dir, "documents"), common.table(spark, sf_dir, "benchmark")).drop("items")


_WORDS = r"regexp_extract_all(translate({}, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')"
OP5_SQL = f"""
WITH d AS (SELECT doc_id, {_WORDS.format("coalesce(text, '')")} AS w FROM documents),
b AS (SELECT item_id, {_WORDS.format("text")} AS w FROM benchmark WHERE text IS NOT NULL AND item_id IS NOT NULL),
win AS (SELECT DISTINCT item_id, least(len(w), 13) AS n, array_to_string(list_slice(w, s, s + least(len(w), 13) - 1), ' ') AS k
        FROM b, unnest(range(1, greatest(len(w) - 12, 1) + 1)) AS t(s) WHERE len(w) > 0),
sizes AS (SELECT DISTINCT n FROM win),
grams AS (SELECT doc_id, s, n, array_to_string(list_slice(w, s, s + n - 1), ' ') AS k FROM d, sizes, unnest(range(1, len(w) - n + 2)) AS t(s) WHERE len(w) >= n),
occ AS (SELECT DISTINCT doc_id, s, g.n, item_id FROM grams g JOIN win USING (n, k)),
hit AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM occ, unnest(range(s, s + n)) AS t(p) GROUP BY doc_id),
its AS (SELECT doc_id, count(DISTINCT item_id) AS n_items, string_agg(DISTINCT item_id::VARCHAR, ',' ORDER BY item_id::VARCHAR) AS s FROM occ GROUP BY doc_id)
SELECT doc_id, len(w)::BIGINT AS n_words, coalesce(n_hit, 0)::BIGINT AS n_hit, coalesce(n_items, 0)::BIGINT AS n_items,
  sha256(coalesce(s, '')) AS items_sha256, coalesce(n_hit > 0 AND 20 * n_hit >= len(w), false) AS contaminated
FROM d LEFT JOIN hit USING (doc_id) LEFT JOIN its USING (doc_id)
"""
