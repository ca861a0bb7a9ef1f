import base64
import hashlib
import random
import re

import numpy as np
import pytest

from foresweep.llm import common, forest_dedup, pseudonyms, warc_index


# --- components ---------------------------------------------------------------------------------
def test_components(spark):
    rng = random.Random(5)
    e = [(rng.randint(0, 60), rng.randint(0, 60)) for _ in range(45)] + [(100 + i, 101 + i) for i in range(30)] + [(200, 200 + i) for i in range(1, 40)] + [(None, 3)]
    up = list(range(300))

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    for a, b in e:
        if a is not None:
            x, y = sorted((root(a), root(b)))
            up[y] = x
    got = {r.node: r.component_id for r in common.components(spark.createDataFrame(e, "a long, b long")).collect()}
    assert got == {x: root(x) for a, b in e if a is not None and a != b for x in (a, b)}


# --- 3 ------------------------------------------------------------------------------------------
def test_forest(spark):
    rng = np.random.default_rng(2)
    x = rng.standard_normal((600, 16)).astype(np.float32)
    for c in range(20):  # groups of near copies
        x[400 + 10 * c : 410 + 10 * c] = x[c] + 0.05 * rng.standard_normal((10, 16)).astype(np.float32)
    rows = [(i, [float(v) for v in r], i % 3) for i, r in enumerate(x)]
    rows += [(1000, rows[0][1], 1), (1001, rows[0][1], 2), (1002, None, 0), (1003, [0.0] * 16, 0), (1004, [float("nan")] * 16, 0), (1005, [None] * 16, 0), (1006, [], 0), (1007, [1.0, 2.0], 0), (1008, [2.0, 4.0], 0), rows[5], (None, rows[0][1], 0)]
    d = spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int").repartition(4)
    got = {r.vec_id: (r.n_links, r.component_id, r.kept) for r in forest_dedup.near_vectors(d, 0.95, leaf=60).collect()}
    ids = [i for i, v, _ in rows if i is not None and v and len(v) == 16 and all(k is not None and np.isfinite(k) for k in v) and any(v)]
    ids = list(dict.fromkeys(ids))
    m = {i: v for i, v, _ in rows}
    u = np.array([np.float32(m[i]).astype(float) for i in ids])
    u /= np.linalg.norm(u, axis=1, keepdims=True)
    near = u @ u.T >= 0.95
    true = [(a, b) for a in range(len(ids)) for b in range(len(ids)) if a != b and near[a, b]]
    assert sum(n for n, _, _ in got.values()) >= 0.99 * len(true)
    degree = {i: int(near[k].sum()) - 1 for k, i in enumerate(ids)}
    assert all(got[i][0] <= degree[i] for i in ids)
    assert got[1002] == (0, 1002, True) and got[1003][0] == got[1004][0] == got[1005][0] == got[1006][0] == 0
    assert got[1007] == (1, 1007, True) and got[1008] == (1, 1007, False)
    assert got[1000][1] == 0 and got[1001][1] == 0 and not got[1000][2]
    assert got[None][1] is None
    assert forest_dedup.near_vectors(d.where("false")).count() == 0


def test_large_leaves(spark, monkeypatch):
    """A third of all rows are near copies: no group is much larger than slice_rows, and no pair is lost."""
    rng = np.random.default_rng(4)
    x = rng.standard_normal((1500, 16)).astype(np.float32)
    x[::3] = x[0] + 0.02 * rng.standard_normal((500, 16)).astype(np.float32)
    d = spark.createDataFrame([(i, [float(v) for v in r]) for i, r in enumerate(x)], "vec_id long, v array<float>").repartition(4)
    u = x.astype(float) / np.linalg.norm(x.astype(float), axis=1, keepdims=True)
    a, b = np.nonzero(u @ u.T >= 0.95)
    true = set(zip(a[a < b].tolist(), b[a < b].tolist()))
    groups, large = spark.sparkContext.accumulator(0), spark.sparkContext.accumulator(0)

    def watch(f):
        def run(ids, *more):
            groups.add(1)
            large.add(len(ids) > 300)
            return f(ids, *more)

        return run

    for name in ("compare", "by_block"):
        if hasattr(forest_dedup, name):
            monkeypatch.setattr(forest_dedup, name, watch(getattr(forest_dedup, name)))
    # leaf=5000: the first trees have one leaf each
    found = [(r.a, r.b) for r in forest_dedup.near_pairs(d, 0.95, leaf=5000, slice_rows=200, trees=2).collect()]
    assert len(found) == len(set(found)) and set(found) <= true and len(true) > 100_000
    assert len(found) >= 0.99 * len(true)
    assert groups.value > 10 and large.value == 0


# --- 9 ------------------------------------------------------------------------------------------
PII = [
    (1, "call +1 (988) 555-2485 or 4041894974608795 now 4041 8949 7460 8795 and 144.35.254.9 x 1234567890123456"),
    (2, "on 2024-02-29 and 31.02.2020 or 28/02/1999, ssn 123-45-6789 000-12-3456 mail Bosbt.42@mail8.example.com"),
    (3, None), (4, ""), (5, "no values 12 here"), (6, "again 4041894974608795. 0012345678901234567890 7 999.1.1.1 1.2.3.4.5"), (6, "again 4041894974608795. 0012345678901234567890 7 999.1.1.1 1.2.3.4.5"),
]


def luhn_ok(d):
    return sum(int(c) if i % 2 == 0 else sum(map(int, str(2 * int(c)))) for i, c in enumerate(reversed(d))) % 10 == 0


def test_pseudonyms(spark):
    d = spark.createDataFrame([(i, t, "en", 1) for i, t in PII], "doc_id long, text string, n_values string, l long").drop("n_values")
    out = pseudonyms.pseudonymise(d, "k1")
    rows = out.collect()
    new = {r.doc_id: r.text for r in rows}
    cards = re.findall(r"\b\d{16}\b", new[1])
    assert cards[0] != "4041894974608795" and luhn_ok(cards[0]) and not luhn_ok(cards[1])
    assert re.search(r"(\d{4} ){3}\d{4}", new[1])[0].replace(" ", "") == cards[0] and cards[0] in new[6]
    assert re.fullmatch(r"on \d{4}-\d\d-\d\d and 31\.02\.2020 or \d\d/\d\d/\d{4}, ssn \d{3}-\d\d-\d{4} 000-12-3456 mail [A-Z][a-z]{4}\.\d\d@mail8\.example\.com", new[2])
    assert new[3] is None and new[4] == "" and new[5] == "no values 12 here" and "999.1.1.1 1.2.3.4.5" in new[6]
    back = {r.doc_id: r.text for r in pseudonyms.pseudonymise(out.drop("n_values"), "k1", reverse=True).collect()}
    assert back == dict(PII)
    other = {r.doc_id: r.text for r in pseudonyms.pseudonymise(d, "k2").collect()}
    assert other[1] != new[1]
    assert pseudonyms.pseudonymise(d.where("false"), "k1").count() == 0
    with pytest.raises(ValueError):
        pseudonyms.pseudonymise(d, "")


def test_pseudonyms_keep_other_columns_and_numbers(spark):
    d = spark.createDataFrame([(1, "order 123456789012 at 1700000000000 mail a1@b.cd", "mine", 7)], "doc_id long, text string, _found string, n_values long")
    r = pseudonyms.pseudonymise(d, "k").first()
    assert r.text.startswith("order 123456789012 at 1700000000000 mail ") and r._found == "mine" and r.n_values == 1


def test_feistel_is_a_permutation(spark):
    from pyspark.sql import functions as F

    r = spark.range(1000).select(pseudonyms.feistel(F.col("id"), 25, 40, F.lit("t"), F.lit("k")).alias("x"))
    assert sorted(x.x for x in r.collect()) == list(range(1000))
    r = spark.range(1000).select(pseudonyms.permuted(F.lpad(F.col("id").cast("string"), 3, "0"), 10, "t", F.lit("k")).alias("x"))
    assert sorted(x.x for x in r.collect()) == [f"{i:03d}" for i in range(1000)]


def test_pseudonyms_are_native(spark):
    plan = pseudonyms.pseudonymise(spark.createDataFrame(PII, "doc_id long, text string"), "k")._jdf.queryExecution().toString()
    assert not re.search("Python|Pandas|Arrow", plan.replace("LocalTableScan", ""))


# --- 10 -----------------------------------------------------------------------------------------
@pytest.fixture(scope="module")
def pages(spark):
    rows = [(i, f"http://Site{i % 3}.Example.com/p{i % 7}?q=1#f", f"<html>{'x' * (i % 5)}</html>") for i in range(40)]
    rows += [(100, "http://hot.example.com/", "same"), (101, "http://hot.example.com/", "same"), (102, None, None), (103, "", ""), (104, "https://a.b/ü x", "日本"), (None, "http://n.com/", "own"), (3, "http://again.com/", "twice")]
    return spark.createDataFrame([(*r, "extra", 1) for r in rows], "page_id long, url string, html string, digest string, offset long").repartition(3)


@pytest.mark.parametrize("least, directory_rows", [(0, 500_000), (5, 500_000), (0, 1)])
def test_warc(spark, pages, least, directory_rows):
    a = warc_index.write(pages, common.new_path(spark, "test_warc"), least, block_lines=7)
    got = sorted(map(str, ((r.page_id, r.payload_bytes, r.payload_digest, r.record_type, r.refers_to) for r in warc_index.read(a, warc_index.keys_of(pages), directory_rows=directory_rows).collect())))
    rows = [(r.page_id, (r.html or "").encode()) for r in pages.collect()]
    want = []
    for i, h in rows:
        same = [j for j, k in rows if k == h and j is not None]
        top = max(same) if same and len(h) >= least and len([1 for _, k in rows if k == h]) > 1 else i
        revisit = top != i
        want.append((i, len(h), base64.b32encode(hashlib.sha1(h).digest()).decode(), "revisit" if revisit else "response", top if revisit else None))
    assert got == sorted(map(str, want))


def test_lookup_and_payload(spark, pages):
    a = warc_index.write(pages, common.new_path(spark, "test_warc"), block_lines=5)
    key = warc_index.url_key("http://HOT.example.com/")
    assert key == "com,example,hot)/"
    rows = warc_index.read(a, spark.createDataFrame([(key,), ("absent",)], "url_key string"), with_payload=True).collect()
    assert {(r.page_id, r.record_type, r.payload) for r in rows} == {(101, "response", b"same"), (100, "revisit", None)}
    assert warc_index.write(pages.where("false"), common.new_path(spark, "test_warc")).directory.count() == 0


def test_broken_record():
    with pytest.raises(ValueError):
        warc_index.parse(warc_index.record(1, "u", b"abc", "D", None)[:-1])
