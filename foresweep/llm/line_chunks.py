"""Removal of passages that repeat across documents, by windows and content-defined chunks of lines.

Windows find every repeated run of lines with `window` or more words, wherever its lines begin and end:
from each line on, and back from each line, the shortest run that has `window` words. The windows
inside a run depend on its lines only and cover all of them. Chunks find shorter passages: a
rolling hash over the hashes of the last two lines chooses boundaries, and a line of `long_line` or
more words is a chunk by itself; both depend on nearby lines only.

A window, or a chunk of `min_words` or more words, whose 128-bit hash occurs elsewhere is a candidate.
Of its occurrences the first (smallest id, then place) stays, and so does one that overlaps the first.
Every other one is compared with the first byte by byte and removed with its line feeds if equal. A
chunk of less than `window` words grows over the neighbouring lines on either side while these equal
those around the first occurrence, until it has `window` words: from there on windows cover the run.
A removed line has an equal one at an earlier place that stays.

The first occurrence of a chunk is found by a pre-aggregated minimum, so a passage in a third of
all documents costs a row each. Its text is joined to the others by the hash; Spark splits a
skewed side. A document that loses all of its words has the empty text.

Null and empty texts stay as they are; rows that repeat an id are separate documents, in order of
their texts' hashes; rows that repeat id and text are one document and all get its text. A null
id comes last.
"""

from __future__ import annotations

from collections import defaultdict

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common
from .ngram_join import Bloom


class Cutter:
    def __init__(self, min_words: int = 8, long_line: int = 20, mean: int = 3, window: int = 25):
        self.min_words, self.long_line, self.mean, self.window = min_words, long_line, mean, window

    def chunks(self, lines: list[bytes], counts: list[int] | None = None) -> list[tuple[int, int, int]]:
        """(first line, end, words) of each chunk; counts: words of each line."""
        out, start, words, last = [], 0, 0, 0
        for i, (line, n) in enumerate(zip(lines, counts or [len(x.split()) for x in lines])):
            h = xxhash.xxh64_intdigest(line)
            if n >= self.long_line:
                if i > start:
                    out.append((start, i, words))
                out.append((i, i + 1, n))
                start, words = i + 1, 0
            else:
                words += n
                rolled = (last * 0x9E3779B97F4A7C15 + h) & (1 << 64) - 1
                if (rolled >> 40) % self.mean == 0:
                    out.append((start, i + 1, words))
                    start, words = i + 1, 0
            last = h
        if start < len(lines):
            out.append((start, len(lines), words))
        return out

    def windows(self, counts: list[int]) -> set[tuple[int, int]]:
        """(first line, end) of the shortest run of `window` or more words from each line on and back from each."""
        out, end, words = set(), 0, 0
        for i, n in enumerate(counts):
            while end < len(counts) and words < self.window:
                words, end = words + counts[end], end + 1
            if words < self.window:
                break
            out.add((i, end))
            words -= n
        first, words = len(counts), 0
        for i in range(len(counts), 0, -1):
            while first > 0 and words < self.window:
                first -= 1
                words += counts[first]
            if words < self.window:
                break
            out.add((first, i))
            words -= counts[i - 1]
        return out

    def candidates(self, lines: list[bytes]) -> set[tuple[int, int]]:
        """(first line, end) of each window and of each chunk of `min_words` or more words."""
        counts = [len(x.split()) for x in lines]
        return self.windows(counts) | {(f, e) for f, e, n in self.chunks(lines, counts) if n >= self.min_words}

    def neighbours(self, counts: list[int], first: int, end: int) -> tuple[int, int]:
        """How far up and down a run of less than `window` words grows at most. It stops at a line that is a window."""
        up, down = first, end
        if sum(counts[first:end]) < self.window:
            words = 0
            while up > 0 and words < self.window and counts[up - 1] < self.window:
                up -= 1
                words += counts[up]
            words = 0
            while down < len(counts) and words < self.window and counts[down] < self.window:
                words += counts[down]
                down += 1
        return up, down


def repeated(docs: DataFrame, cutter: Cutter) -> DataFrame:
    """(ord, spans) of every document that loses lines: what docs(ord, text) repeats. ord is the
    document's key and place in the order of occurrences."""

    def occurrences(batches):
        for b in common.slices(batches):
            out = defaultdict(list)
            for order, t in zip(b.column(0).to_pylist(), common.texts(b)):
                lines = t.split(b"\n")
                for first, end in sorted(cutter.candidates(lines)):
                    for k, v in zip(("chunk", "ord", "place", "lines"), (xxhash.xxh3_128_digest(b"\n".join(lines[first:end])), order, first, end - first)):
                        out[k].append(v)
            yield pa.RecordBatch.from_pydict({k: out.get(k, []) for k in ("chunk", "ord", "place", "lines")}, schema=pa.schema([("chunk", pa.binary()), ("ord", pa.binary()), ("place", pa.int32()), ("lines", pa.int32())]))

    seen = common.saved(docs.select("ord", "text").mapInArrow(occurrences, "chunk binary, ord binary, place int, lines int"), "chunks")
    first = seen.groupBy("chunk").agg(F.min(F.struct("ord", "place", "lines")).alias("f"), F.count("*").alias("n")).where("n > 1").select("chunk", F.col("f.ord").alias("ord0"), F.col("f.place").alias("place0"), F.col("f.lines").alias("lines0"))
    first = common.saved(first, "first_chunks")
    # which documents hold a first or a later occurrence, and where (equal rows are one document)
    later = seen.join(first, "chunk").where("not (ord = ord0 and place < place0 + lines0)").select("chunk", "ord", "place", "lines", F.lit(False).alias("is_first"))
    both = later.union(first.select("chunk", F.col("ord0").alias("ord"), F.col("place0").alias("place"), F.col("lines0").alias("lines"), F.lit(True).alias("is_first")))
    marks = common.saved(both.groupBy("ord").agg(F.collect_set(F.struct("chunk", "place", "lines", "is_first")).alias("marks")), "marks")  # bounded by the lines of a document
    held = held_by(docs, marks)[0].dropDuplicates(["ord"]).join(marks, "ord").select("ord", "text", "marks")

    def around(batches):
        """The text of each marked window or chunk with its neighbouring lines."""
        for b in common.slices(batches):
            out = defaultdict(list)
            for row, t, marks in zip(b.column(0).to_pylist(), common.texts(b), b.column(2).to_pylist()):
                lines = t.split(b"\n")
                counts = [len(x.split()) for x in lines]
                for m in marks:
                    f, e = m["place"], m["place"] + m["lines"]
                    up, down = cutter.neighbours(counts, f, e)
                    for k, v in zip(("chunk", "is_first", "ord", "place", "before", "body", "behind"), (m["chunk"], m["is_first"], row, f, lines[up:f], lines[f:e], lines[e:down])):
                        out[k].append(v)
            yield pa.RecordBatch.from_pydict(dict(out), schema=pa.schema([("chunk", pa.binary()), ("is_first", pa.bool_()), ("ord", pa.binary()), ("place", pa.int32()), *((k, pa.list_(pa.binary())) for k in ("before", "body", "behind"))]))

    texts = common.saved(held.mapInArrow(around, "chunk binary, is_first boolean, ord binary, place int, before array<binary>, body array<binary>, behind array<binary>"), "chunk_texts")
    heads = texts.where("is_first").select("chunk", *(F.col(k).alias(f"{k}0") for k in ("before", "body", "behind")))
    pairs = texts.where("not is_first").join(heads, "chunk")

    def compare(batches):
        for b in common.slices(batches, 1024):
            out = defaultdict(list)
            cols = {k: b.column(k).to_pylist() for k in b.schema.names}
            for i, row in enumerate(cols["ord"]):
                if cols["body"][i] != cols["body0"][i]:
                    continue
                up = down = 0
                x, y = cols["before"][i][::-1], cols["before0"][i][::-1]
                while up < min(len(x), len(y)) and x[up] == y[up]:
                    up += 1
                x, y = cols["behind"][i], cols["behind0"][i]
                while down < min(len(x), len(y)) and x[down] == y[down]:
                    down += 1
                out["ord"].append(row)
                out["first_line"].append(cols["place"][i] - up)
                out["n_lines"].append(up + len(cols["body"][i]) + down)
            if out:
                yield pa.RecordBatch.from_pydict(dict(out), schema=pa.schema([("ord", pa.binary()), ("first_line", pa.int32()), ("n_lines", pa.int32())]))

    found = pairs.select("ord", "place", "before", "body", "behind", "before0", "body0", "behind0").mapInArrow(compare, "ord binary, first_line int, n_lines int")
    out = common.saved(found.groupBy("ord").agg(F.collect_list(F.struct("first_line", "n_lines")).alias("spans")), "spans")
    common.dropped(seen, first, marks, texts)
    return out


def held_by(docs: DataFrame, keys: DataFrame) -> tuple[DataFrame, DataFrame]:
    """docs split by a Bloom filter of fixed size on ord: rows that may have a key, and rows that have none.
    So only the first part's texts go into a shuffle."""
    bits = docs.sparkSession.sparkContext.broadcast(Bloom.of(keys.select(F.xxhash64("ord").alias("id"))))
    tagged = docs.withColumn("_h", F.xxhash64("ord"))

    def part(want: bool):
        def run(batches):
            for b in batches:
                h = b.column(b.num_columns - 1).to_numpy(zero_copy_only=False)
                yield b.filter(pa.array(Bloom.test(bits.value, h) == want))

        return tagged.mapInArrow(run, tagged.schema).drop("_h")

    return part(True), part(False)


def keep_lines(text: str, spans) -> tuple[str, int, int]:
    """The text without the spans, lines removed, words removed."""
    lines = text.split("\n")
    drop = np.zeros(len(lines), bool)
    for s in spans or []:
        drop[max(0, s["first_line"]) : s["first_line"] + s["n_lines"]] = True
    return "\n".join(x for x, d in zip(lines, drop) if not d), int(drop.sum()), sum(len(x.encode().split()) for x, d in zip(lines, drop) if d)


def dedup_lines(docs: DataFrame, cutter: Cutter | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """All columns of docs with the text cleaned, and removed_lines and removed_words (int), which replace input columns
    of these names; other columns pass through whatever they are called."""
    cutter = cutter or Cutter()
    docs = docs.drop("removed_lines", "removed_words")
    schema = docs.schema
    names = [f"c{i}" for i in range(len(docs.columns))]  # own names meanwhile
    key_id, text = names[docs.columns.index(id_col)], names[docs.columns.index(text_col)]
    # the order of occurrences: id (null last), then a hash of the text
    key = F.concat(F.coalesce(F.unhex(F.lpad(F.hex(F.col(key_id).cast("long").bitwiseXOR(F.lit(-(1 << 63)))), 16, "0")), F.unhex(F.lit("FF" * 9))), F.unhex(F.sha1(F.coalesce(F.col(text), F.lit("")).cast("binary"))))
    docs = docs.toDF(*names).withColumn("ord", key)
    spans = repeated(docs.select("ord", F.col(text).cast("string").alias("text")), cutter)

    def clean(batches):
        for b in common.slices(batches):
            done = [(t, 0, 0) if t is None or not s else keep_lines(t, s) for t, s in zip(b.column(text).to_pylist(), b.column("spans").to_pylist())]
            cols = [pa.array([d[0] for d in done], pa.string()) if c == text else b.column(c) for c in names]
            yield pa.RecordBatch.from_arrays([*cols, pa.array([d[1] for d in done], pa.int32()), pa.array([d[2] for d in done], pa.int32())], [*names, "removed_lines", "removed_words"])

    from pyspark.sql import types as T

    counts = [T.StructField("removed_lines", T.IntegerType()), T.StructField("removed_words", T.IntegerType())]
    out = T.StructType([T.StructField(n, f.dataType, f.nullable) for n, f in zip(names, schema.fields)] + counts)
    some, others = held_by(docs, spans)
    joined = some.join(spans, "ord", "left").select(*names, "spans")
    same = others.select(*names, F.lit(0).alias("removed_lines"), F.lit(0).alias("removed_words"))
    return same.union(joined.mapInArrow(clean, out)).toDF(*(f.name for f in schema.fields), "removed_lines", "removed_words")


def op4_line_chunks(spark: SparkSession, sf_dir: str) -> DataFrame:
    return dedup_lines(common.table(spark, sf_dir, "documents").select("doc_id", "text"))
