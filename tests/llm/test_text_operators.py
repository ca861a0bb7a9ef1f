import hashlib
import random
import re
from collections import Counter, defaultdict

import pytest
from pyspark.sql import functions as F

from foresweep.llm import common, hmm_score, line_chunks, ngram_join, phrase_index, piece_codec, toxicity

LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def lower(t):
    return (t or "").translate(LOWER)


def split_words(t):
    return re.findall(r"[^\x20\x09-\x0D]+", lower(t))


# --- 1 and 7 ------------------------------------------------------------------------------------
@pytest.fixture(scope="module")
def own():
    import sentencepiece

    return sentencepiece.SentencePieceProcessor(model_file=piece_codec.model_path())


def test_codec_has_the_library_s_ids(docs, corpus, own):
    got = sorted((str(r.doc_id), r.ids, r.round_trip) for r in piece_codec.encode(docs, piece_codec.model_path()).collect())
    want = sorted((str(i), own.encode(t or ""), "▁" not in (t or "")) for i, t in corpus)
    assert got == want
    assert piece_codec.parity(docs, piece_codec.model_path()).first().asDict() == {"n": len(corpus), "bad": 0}


def test_codec_decodes(docs, corpus):
    enc = piece_codec.encode(docs.where("doc_id >= 0"), piece_codec.model_path())
    back = {r.doc_id: r.text for r in piece_codec.decode(enc, piece_codec.model_path()).collect()}
    for i, t in corpus:
        if i is not None:
            assert back[i] == (t or "").replace("▁", " ")


@pytest.mark.parametrize("text", ["", " ", "\n", " \n \n", "a\n b", "\ta\r\nb", "▁x▁ ▁", "<0x0A></s><unk>", "x" * 300, " " * 30 + "q", "a\x00b"])
def test_codec_edges(text, own):
    c = piece_codec.codec(piece_codec.model_path())
    assert c.encode([text.encode()])[0].tolist() == own.encode(text)
    assert c.whole([text])[0].tolist() == own.encode(text) or "▁" in text


def test_unigram_model_is_rebuilt():
    """A unigram model file written by hand: scores, byte fallback and the marker."""
    import struct

    def field(n, kind, body):
        return bytes([n << 3 | kind]) + (bytes([len(body)]) + body if kind == 2 else body)

    def piece(p, s, k=1):
        return field(1, 2, field(1, 2, p.encode()) + field(2, 5, struct.pack("<f", s)) + field(3, 0, bytes([k])))

    data = piece("<unk>", 0, 2) + b"".join(piece(f"<0x{i:02X}>", -9, 6) for i in range(256)) + piece("▁ab", -1) + piece("▁", -2) + piece("a", -3) + piece("b", -3)
    trainer = field(3, 0, b"\x01") + b"\x98\x02\x01"
    data += field(2, 2, trainer)
    m = piece_codec.Model(data)
    assert m.kind == "unigram" and m.byte_fallback and m.pieces[257] == ("▁ab", -1.0, 1)
    assert piece_codec.build(m).encode("ab b", add_special_tokens=False).tokens == ["▁ab", "▁", "b"]


def test_token_counts(docs, corpus, own):
    got = sorted((str(r.doc_id), r.n_bytes, r.n_tokens, r.over_limit) for r in piece_codec.count_tokens(docs, piece_codec.model_path(), 4096, 50).collect())
    assert got == sorted((str(i), len((t or "").encode()), len(own.encode(t or "")), len(own.encode(t or "")) > 4096) for i, t in corpus)


def test_empty_tables(docs):
    none = docs.where("false")
    assert piece_codec.encode(none, piece_codec.model_path()).count() == 0
    assert piece_codec.count_tokens(none, piece_codec.model_path()).count() == 0
    assert hmm_score.score(none, iterations=1).count() == 0
    assert line_chunks.dedup_lines(none).count() == 0
    assert ngram_join.similar_documents(none).count() == 0
    assert phrase_index.decontaminate(none, none.select(F.col("doc_id").alias("item_id"), "text")).count() == 0
    model = toxicity.train(none, none.select("doc_id", F.lit(1).alias("toxic")))
    assert toxicity.score(none, model).count() == 0


# --- 2 ------------------------------------------------------------------------------------------
def test_hmm_scores(docs, corpus):
    import math
    import zlib

    rows = hmm_score.score(docs, states=3, iterations=3).collect()
    assert len(rows) == len(corpus)
    crc = lambda i: zlib.crc32(b"" if i is None else str(i).encode()) % 5
    c = Counter()
    for i, t in corpus:
        if crc(i) != 1:
            c.update([*split_words(t), None])
    n, v = sum(c.values()), len(c)
    want = defaultdict(list)
    for i, t in corpus:
        w = [*split_words(t), None]
        want[i].append((crc(i) == 1, len(w), sum(c[x] > 0 for x in w), n, round(sum(math.log10((c[x] + 0.5) / (n + 0.5 * (v + 1))) for x in w), 6)))
    got = defaultdict(list)
    for r in rows:
        got[r.doc_id].append((r.held_out, r.n_tokens, r.n_known, r.train_tokens, round(r.base_score, 6)))
        assert r.score < 0 and math.isfinite(r.score)
    assert {k: sorted(x) for k, x in got.items()} == {k: sorted(x) for k, x in want.items()}


def test_hmm_is_a_distribution_and_exact():
    import itertools

    import numpy as np

    m = hmm_score.Hmm.first(3, np.array([0.5, 0.3, 0.2]))
    x = [0, 2, 1, 1, 0]
    brute = sum(m.start[s[0]] * m.emit[x[0], s[0]] * np.prod([m.move[s[i - 1], s[i]] * m.emit[x[i], s[i]] for i in range(1, 5)]) for s in itertools.product(range(3), repeat=5))
    assert np.isclose(m.score([np.array(x, np.uint16)])[0], np.log10(brute))
    total = sum(10 ** m.score([np.array(s, np.uint16)])[0] for s in itertools.product(range(3), repeat=4))
    assert np.isclose(total, 1)
    long = np.array([0, 1, 2, 0, 1] * 100, np.uint16)
    a, s = m.start, 0.0
    for i, k in enumerate(long):
        a = (a if i == 0 else a @ m.move) * m.emit[k]
        s += np.log10(a.sum())
        a = a / a.sum()
    assert np.isclose(m.score([long])[0], s)


def test_baum_welch_climbs():
    import numpy as np

    rng = np.random.default_rng(0)
    data = [np.concatenate([rng.integers(0, 5, 30), rng.integers(5, 10, 30)]).astype(np.uint16) for _ in range(20)]
    m, flat, seen = hmm_score.Hmm.first(2, np.full(10, 0.1)), np.full(10, 1e-9), []
    for _ in range(8):
        into = [np.zeros(2), np.zeros(2), np.zeros((2, 2)), np.zeros((10, 2)), 0.0]
        m.counts(data, into)
        assert np.isclose(into[3].sum(), 1200)
        seen.append(into[4])
        m = m.updated(into, flat)
    assert seen[-1] > seen[0] and seen[-1] > -1200 * 0.85


# --- 4 ------------------------------------------------------------------------------------------
def test_repeated_passages_go(docs, corpus):
    out = {(r.doc_id, r.removed_lines): r for r in line_chunks.dedup_lines(docs).collect()}
    rows = list(out.values())
    text = {r.doc_id: r.text for r in rows if r.doc_id is not None}
    before = dict(corpus)
    passage = before[100].split("\n")[1:4]
    assert text[100] == before[100]
    for i in range(101, 105):
        assert not any(line in text[i].split("\n") for line in passage)
        assert text[i].split("\n") == [before[i].split("\n")[0], before[i].split("\n")[-1]]
    assert text[3] == before[3] and text[300] == "" and text[301] == ""
    assert text[306] is None and text[305] == ""
    for i in range(200, 208):
        assert text[i] == before[i]
    assert set(docs.columns) < set(line_chunks.dedup_lines(docs).columns)


def test_line_columns_with_clashing_names(docs, corpus):
    plain = {(str(r.doc_id), r.text) for r in line_chunks.dedup_lines(docs.select("doc_id", "text")).collect()}
    for c in ("spans", "_h", "ord", "c0", "chunk"):
        got = line_chunks.dedup_lines(docs.select("doc_id", "text", F.lit(5).alias(c), F.lit("x").alias("removed_lines")))
        assert got.columns == ["doc_id", "text", c, "removed_lines", "removed_words"]
        rows = got.collect()
        assert {(str(r.doc_id), r.text) for r in rows} == plain and all(r[c] == 5 for r in rows) and all(isinstance(r.removed_lines, int) for r in rows)


def test_boundaries_resist_shifts():
    c = line_chunks.Cutter(long_line=1000)
    lines = [f"line {i} of some words".encode() for i in range(200)]
    spans = lambda x: {b"\n".join(x[a:b]) for a, b, _ in c.chunks(x)}
    assert len(spans(lines) & spans([b"new"] + lines)) >= len(spans(lines)) - 2


def test_passages_of_short_lines(spark):
    """Between unrelated short lines, whatever their number and length; the first stays, also of one that repeats itself."""
    rng, rows, whole = random.Random(5), [], {}
    say = lambda n: "".join(rng.choice("abcdefghij") for _ in range(7)) + " said" * (n - 1)
    for k, (lines, words) in enumerate([(3, 18), (4, 13), (5, 11), (6, 9), (8, 7), (13, 4), (26, 2), (30, 1), (3, 9), (60, 1), (2, 24)] * 4):
        passage = [say(words) for _ in range(lines)]
        passage[1:1] = [""] * (12 * (k % 2))  # blank lines within
        for i in (2 * k, 2 * k + 1):
            around = [[say(rng.randint(1, 9)) for _ in range(3)] for _ in range(2)]
            rows.append((i, "\n".join(around[0] + passage + around[1])))
            whole[i] = rows[-1][1] if i % 2 == 0 else "\n".join(around[0] + around[1])
    rows += [(900, "\n".join(["again"] * 30)), (901, "\n".join(["twice"] * 80))]
    whole |= {900: rows[-2][1], 901: "\n".join(["twice"] * 25)}
    out = line_chunks.dedup_lines(spark.createDataFrame(rows, "doc_id long, text string"))
    assert {r.doc_id: r.text for r in out.collect()} == whole


# --- 5 ------------------------------------------------------------------------------------------
def alnum(t):
    return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", lower(t))


def test_decontamination(spark, docs, corpus):
    src = dict(corpus)
    items = [(1, " ".join(src[308].split(" ")[500:530])), (2, "ONE, two!"), (3, None), (4, "..."), (5, src[3]), (6, src[3]), (10, "never there at all")]
    rows = phrase_index.decontaminate(docs, spark.createDataFrame(items, "item_id long, text string")).collect()
    want = defaultdict(list)
    for i, t in corpus:
        w, hit, found = alnum(t), set(), set()
        for k, x in items:
            x = alnum(x)
            for at in range(max(1, len(x) - 12) if x else 0):
                win = x[at : at + 13]
                for p in range(len(w) - len(win) + 1):
                    if w[p : p + len(win)] == win:
                        hit |= set(range(p, p + len(win)))
                        found.add(k)
        want[i].append((len(w), len(hit), len(found), hashlib.sha256(",".join(sorted(map(str, found))).encode()).hexdigest(), bool(hit) and 20 * len(hit) >= len(w)))
    got = defaultdict(list)
    for r in rows:
        got[r.doc_id].append((r.n_words, r.n_hit, r.n_items, r.items_sha256, r.contaminated))
    assert {k: sorted(v) for k, v in got.items()} == {k: sorted(v) for k, v in want.items()}
    # in several batches of items
    key = lambda r: (str(r.doc_id), r.n_words, r.n_hit, r.n_items, r.items_sha256, r.contaminated)
    few = phrase_index.decontaminate(docs, spark.createDataFrame(items, "item_id long, text string"), item_mb=0).collect()
    assert sorted(map(key, few)) == sorted(map(key, rows))


def test_row_groups_of_postings_are_bounded(spark):
    """However many segments a task writes, neither its writer nor a reader's batch holds more than some MB of them."""
    import pyarrow.dataset as ds

    numbers = F.transform(F.sequence(F.lit(1), F.lit(120_000)), lambda i: F.conv(F.pmod(F.xxhash64("id", i), F.lit(1 << 30)).cast("string"), 10, 36))
    d = spark.range(24, numPartitions=1).select(F.col("id").alias("doc_id"), F.array_join(numbers, " ").alias("text"))
    index = phrase_index.build(d, segment_mb=1)
    groups = [f.metadata.row_group(i) for f in ds.dataset(index._scratch.removeprefix("file://"), format="parquet").get_fragments() for i in range(f.metadata.num_row_groups)]
    rows, size = sum(g.num_rows for g in groups), sum(g.total_byte_size for g in groups)
    assert rows >= 12 and size > 3 * (8 << 20)
    assert all(g.num_rows <= (8 << 20) * rows / size * 2 + 1 for g in groups)
    common.dropped(index)


def test_long_texts_come_in_runs():
    text = b"one two  three " * 5000 + b"x" * 3000 + b" end"
    for size in (10, 100, 5000, 1 << 20):
        assert [w for some in phrase_index.word_runs(text, size) for w in some] == text.split()


def test_phrase_and_proximity(spark):
    d = spark.createDataFrame([(1, "the quick brown fox"), (2, "quick the brown"), (3, "quick"), (4, None)], "doc_id long, text string")
    index = common.saved(phrase_index.build(d), "test_index")
    exact = {tuple(r) for r in phrase_index.search(index, [(7, [b"quick", b"brown"]), (8, [b"quick"]), (9, [b"none"])]).collect()}
    assert exact == {(7, 1, 1), (8, 1, 1), (8, 2, 0), (8, 3, 0)}
    near = {(r.phrase_id, r.doc_id) for r in phrase_index.search(index, [(7, [b"quick", b"brown"])], span=2).collect()}
    assert near == {(7, 1), (7, 2)}


# --- 6 ------------------------------------------------------------------------------------------
def test_toxicity(spark):
    import random

    rng = random.Random(1)
    syl = [a + b for a in "bdfgklmnprst" for b in "aeiou"]
    word = lambda: "".join(rng.choice(syl) for _ in range(rng.randint(2, 4)))
    rows, labels = [], []
    for i in range(400):
        w = [word() for _ in range(150)]
        if i % 4 == 0:
            for p in rng.sample(range(150), 6):
                w[p] = rng.choice(["zyxwvut", "qqwhhjx", "xxvvzzj"])
        rows.append((i, " ".join(w)))
        labels.append((i, 1 if i % 4 == 0 else 0))
    rows += [(1000, ""), (1001, None), (None, "abc"), (0, rows[0][1])]
    d = spark.createDataFrame(rows, "doc_id long, text string")
    lab = spark.createDataFrame([*labels, (5000, 1), (7, None), (None, 1)], "doc_id long, toxic int")
    model = toxicity.train(d, lab)
    got = toxicity.score(d, model).collect()
    assert len(got) == len(rows)
    held = [r for r in got if r.held_out and r.doc_id is not None and r.doc_id < 400]
    hits = [r.predicted == (r.doc_id % 4 == 0) for r in held]
    assert sum(hits) / len(hits) > 0.95
    assert all(0 <= r.score <= 1 and r.predicted == int(r.score >= 0.7) for r in got)
    left = {r.doc_id for r in toxicity.rejected(d, model).collect()}
    assert {1000, 1001} <= left


def test_rich_toxic_vocabulary():
    """Marked beginnings grow with the words that qualify, and a rare one doesn't end the list."""
    rng = random.Random(2)
    word = lambda letters, n: "".join(rng.choice(letters) for _ in range(n)).encode()
    plain, marked = [word("aeioubdfgklm", 6) for _ in range(800)], [word("vwxyzqjh", 9) for _ in range(160)]

    def texts(n, of):
        return [b" ".join(rng.sample([*rng.choices(plain, k=90), *rng.sample(marked, of)], 90 + of)) for _ in range(n)]

    model = toxicity.fit(texts(300, 12), texts(300, 0))
    assert sum(w[:6] in model.toxic for w in marked) > 0.9 * len(marked)
    assert len(model.toxic) - len(model.ordinary) > 1000
    held = model.scores(texts(100, 12) + texts(100, 0)) >= 0.7
    assert held[:100].mean() > 0.95 and held[100:].mean() < 0.05
    # xxxxx is in 12 texts, but 8 of them have a better beginning, so 4 are left to it, fewer than the least of 8
    rare = [b"xxxxxaaaa"] * 8 + [b"xxxxxb", b"xxxxxc", b"xxxxxd", b"xxxxxe"]
    got = toxicity.distinctive([*rare, *[b"second"] * 8, *[b"other"] * 300], [b"second"] * 6 + [b"other"] * 2874)
    assert b" second" in got and b" xxxxxaaaa" in got


def test_every_ordinary_text_trains():
    """A long first text doesn't keep the others out of the ordinary dictionary."""
    rng = random.Random(6)
    long = b" ".join("".join(rng.choices("abcdefgh", k=5)).encode() for _ in range(8 * 60_000))
    later = [b"the quick brown fox jumps over lazy dogs %s" % (b"x" * i) for i in range(1, 300)]
    assert b"brown fox jumps" in toxicity.fit([b"zyxwvut"] * 3, [long, *later]).ordinary



# --- 8 ------------------------------------------------------------------------------------------
def brute_components(corpus, n, percent):
    sets = []
    for i, t in corpus:
        w = split_words(t)
        sets.append((i, frozenset(tuple(w[k : k + n]) for k in range(len(w) - n + 1)) if len(w) >= n else frozenset([tuple(w)] if w else [])))
    up = {i: i for i, _ in sets if i is not None}

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    for a, (i, s) in enumerate(sets):
        for j, t in sets[a + 1 :]:
            if i is not None and j is not None and s and t and 100 * len(s & t) >= percent * len(s | t):
                x, y = sorted((root(i), root(j)))
                up[y] = x
    return sorted((str(i), len(s), None if i is None else root(i)) for i, s in sets)


@pytest.mark.parametrize("n, percent", [(3, 90), (5, 80)])
def test_ngram_join(docs, corpus, n, percent):
    got = sorted((str(r.doc_id), r.n_shingles, r.component_id) for r in ngram_join.similar_documents(docs, n, percent).collect())
    assert got == brute_components(corpus, n, percent)


def test_all_links(docs, corpus):
    _, _, links = ngram_join.join(docs.where("doc_id between 200 and 207"), 5, 80, all_links=True)
    sets = {i: {tuple(split_words(t)[k : k + 5]) for k in range(96)} for i, t in corpus if i is not None and 200 <= i < 208}
    want = {(i, j) for i in sets for j in sets if i < j and 100 * len(sets[i] & sets[j]) >= 80 * len(sets[i] | sets[j])}
    assert {(r.a, r.b) for r in links.collect()} == want and want
