"""Web archives and embeddings, and the pipeline."""

import base64
import hashlib
import io
from collections import Counter

import numpy as np
import pytest

PAGES = [(5, "http://a/", "<p>one</p>", 1), (2, "http://b/ é", "<p>one</p>", 1), (9, None, None, 1), (7, "", "", 1), (1, "u", "tränen 😀" * 50, 1), (2, "http://b/ é", "<p>one</p>", 1), (None, "x", "<p>one</p>", 1), (11, "x", "y" * 300_000, 1)]


def test_archives_round_trip(spark):
    from pairsieve.llm.store import new_path
    from pairsieve.llm.warc import op7_warc, read_archives, write_archives

    df = spark.createDataFrame(PAGES, "page_id long, url string, html string, refers_to int").repartition(3)
    first = {}
    for i, _, h, _ in PAGES:
        if i is not None:
            first[h or ""] = min(first.get(h or "", i), i)
    want = Counter()
    for i, _, h, _ in PAGES:
        b = (h or "").encode()
        again = i is not None and i != first[h or ""]
        want[(i, len(b), base64.b32encode(hashlib.sha1(b).digest()).decode(), "revisit" if again else "response", first[h or ""] if again else None)] += 1
    assert Counter(map(tuple, op7_warc(df).collect())) == want
    back = read_archives(write_archives(df, new_path(spark, "warc-test")))
    assert Counter(r.html for r in back.where("record_type = 'response'").collect()) == Counter({"": 1, "<p>one</p>": 3, "tränen 😀" * 50: 1, "y" * 300_000: 1})
    assert op7_warc(df.limit(0)).count() == 0


def test_repeated_page_id_keeps_its_own_payload(spark):
    from pairsieve.llm.store import new_path
    from pairsieve.llm.warc import read_archives, write_archives

    rows = [(1, "A"), (2, "A"), (2, "B"), (3, "B"), (None, "A"), (None, None), (4, None)]
    back = read_archives(write_archives(spark.createDataFrame(rows, "page_id long, html string"), new_path(spark, "warc-test"))).collect()
    assert Counter((r.page_id, r.record_type, r.refers_to, r.html) for r in back) == Counter(
        [(1, "response", None, "A"), (2, "revisit", 1, None), (2, "response", None, "B"), (3, "revisit", 2, None), (None, "response", None, "A"), (None, "response", None, ""), (4, "response", None, "")]
    )


def test_reader_uses_the_dictionary_and_refuses_bad_archives():
    from pairsieve.llm import warc

    pages = [f"<html><title>page {i}</title>" + "<div class=common>shared text of all pages</div>" * 20 for i in range(300)]
    shared = warc.train([p.encode() for p in pages])
    assert shared
    archive = warc.Archive(shared)
    for i, p in enumerate(pages[:20]):
        archive.add(warc.page_record(i, f"http://x/{i}", p.encode(), None))
    raw = archive.out.getvalue()
    assert int.from_bytes(raw[:4], "little") == warc.DICT_MAGIC
    got = [warc.parse(x) for x in warc.frames(io.BytesIO(raw))]
    assert [f["warc-type"] for f, _ in got] == ["warcinfo"] + ["response"] * 20
    assert [warc.read_page(*g)[-1].decode() for g in got[1:]] == pages[:20]
    with pytest.raises(warc.WarcError):
        list(warc.frames(io.BytesIO(raw[:-3])))
    with pytest.raises(warc.WarcError):
        list(warc.frames(io.BytesIO(raw), dictionary_from_head=False))
    good = warc.page_record(1, "u", b"abc", None)
    for bad in (good.replace(b"WARC/1.1", b"WARC/9.9"), good[:-1], good.replace(b"abc\r\n", b"abd\r\n"), good.replace(b"WARC-Date", b"WARC Date ")):
        with pytest.raises(warc.WarcError):
            fields, block = warc.parse(bad)
            warc.read_page(fields, block)
            raise AssertionError(bad[:40])


def brute(rows, cosine=0.93):
    n, comp = [0] * len(rows), list(range(len(rows)))
    ok = [r[1] is not None and r[2] is not None and len(r[1]) > 0 and all(x is not None and np.isfinite(x) for x in r[1]) and any(r[1]) for r in rows]
    link = np.zeros((len(rows), len(rows)), bool)
    for i, a in enumerate(rows):
        for j, b in enumerate(rows):
            if i != j and ok[i] and ok[j] and a[2] == b[2] and len(a[1]) == len(b[1]):
                x, y = np.array(a[1], np.float32).astype(float), np.array(b[1], np.float32).astype(float)
                link[i, j] = x @ y / np.linalg.norm(x) / np.linalg.norm(y) >= cosine
    n = link.sum(1)
    for _ in rows:
        comp = [min([comp[i], *(comp[j] for j in np.nonzero(link[i])[0])]) for i in range(len(rows))]
    least = {}
    for i, c in enumerate(comp):
        least[c] = min(least.get(c, 1 << 60), rows[i][0])
    return [(rows[i][0], int(n[i]), least[comp[i]]) for i in range(len(rows))]


def test_embedding_links_match_brute_force(spark):
    from pairsieve.llm import embedding_dedup as E

    rng = np.random.default_rng(2)
    rows, i = [], 0
    for label in (0, 1, 2):
        for _ in range(60):
            c = rng.normal(size=16)
            for _ in range(rng.integers(1, 6)):
                rows.append((i, (c + rng.normal(size=16) * 0.15).astype(np.float32).tolist(), label))
                i += 1
    rows += [(i, rows[0][1], 0), (i + 1, rows[0][1], 1), (i + 2, None, 0), (i + 3, [0.0] * 16, 0), (i + 4, [None] + [1.0] * 15, 0), (i + 5, [float("nan")] * 16, 0), (i + 6, [float("inf")] + [0.0] * 15, 0)]
    rows += [(i + 7, rows[3][1], None), (i + 8, [], 0), (i + 9, [1.0, 0.0], 0), (i + 10, [1.0, 0.1], 0), (i + 11, (np.array(rows[5][1]) * 1e-30).tolist(), rows[5][2])]
    df = spark.createDataFrame([(*r, 7, "x") for r in rows], "vec_id long, embedding array<float>, label int, n_links int, list string").repartition(4)
    old = E.BLOCK, E.LIST_ROWS
    E.BLOCK, E.LIST_ROWS = 16, 20
    try:
        got = sorted((r.vec_id, r.n_links, r.component_id) for r in E.near_duplicates(df, reach=1.0).collect())
        near = {r.vec_id: r.n_links for r in E.near_duplicates(df).collect()}
    finally:
        E.BLOCK, E.LIST_ROWS = old
    want = sorted(brute(rows))
    assert got == want
    assert sum(near.values()) >= 0.95 * sum(w[1] for w in want) and all(near[w[0]] <= w[1] for w in want)
    assert E.near_duplicates(df.limit(0)).count() == 0


def test_pipeline_stages(spark, sf):
    import corpus_pipeline as c

    from pairsieve.llm.quality import op4_quality
    from pairsieve.llm.store import written

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    seen = []
    for k, (_, f) in enumerate(c.STAGES):
        out = written(f(spark, docs, sf), "t")
        if k < len(c.STAGES) - 1:
            assert out.columns == docs.columns
        seen.append(out)
        docs = out
    first = {r[0] for r in seen[0].select("doc_id").collect()}
    assert first == {r[0] for r in op4_quality(spark.read.parquet(f"{sf}/documents.parquet")).where("kept").select("doc_id").collect()}
    assert seen[1].count() <= seen[0].count() and seen[2].count() == seen[1].count()
    pieces = seen[4].groupBy("sequence_id").agg({"length": "sum"}).collect()
    assert max(r[1] for r in pieces) <= 2048
