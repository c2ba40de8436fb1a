"""The pipeline from end to end against plain code: every stage on what the stage before it kept."""

import math
import re
import zlib
from collections import Counter, defaultdict

import duckdb
import numpy as np
import pytest

from .test_documents import WORD, brute_features, brute_spans
from .test_near_copies import brute

GENERIC = re.compile(r"(?<![A-Za-z0-9+/_=-])[A-Za-z0-9+/_=-]{20,}")
NAMES = ("assign", "access", "hex", "generic")
COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


@pytest.fixture(scope="module")
def table(spark, sf, tmp_path_factory):
    """The given documents, and rows with secrets: one value with many owners, others with one."""
    given = [tuple(r) for r in spark.read.parquet(f"{sf}/documents.parquet").select(*COLUMNS).collect()]
    rng = np.random.default_rng(6)
    prose = lambda: " ".join(f"{rng.choice(['the', 'of', 'and', 'word', 'stone', 'river', 'tree'])} n{rng.integers(900)}x" for _ in range(80))
    shared = "Zx9" + "abQ7" * 6
    more = []
    for i in range(12):
        own = "".join(rng.choice(list("ABCDEFghijklm0123456789"), 30))
        text = f"{prose()} key {shared} {prose()} password = hunter{i}hunter2 and {own} {'0123456789abcdef' * 2} {prose()}"
        more.append((10_000 + i, text, ("en", "fr")[i // 6], f"owner{i % 6}", len(text)))
    more += [(20_000, None, "en", "owner0", None), (20_001, "", "en", None, 0)]
    path = tmp_path_factory.mktemp("pipe")
    spark.createDataFrame(given + more, "doc_id long, text string, lang string, source string, n_chars long").repartition(3).write.parquet(f"{path}/documents.parquet")
    return str(path)


@pytest.fixture(scope="module")
def stages(spark, table):
    """The rows of documents and of every stage."""
    import corpus_pipeline as c
    from pairsieve.llm.store import written

    docs = spark.read.parquet(f"{table}/documents.parquet")
    out = [[tuple(r) for r in docs.select(*COLUMNS).collect()]]
    for k, (_, stage) in enumerate(c.STAGES):
        docs = written(stage(spark, docs, table), f"test{k}")
        assert k == len(c.STAGES) - 1 or docs.columns == COLUMNS
        out.append([tuple(r) for r in docs.collect()])
    return out


def posterior(votes):
    """p_good of rows of votes, by expectation-maximisation over rows, not over patterns of votes."""
    from pairsieve.llm import quality as Q

    k, n = votes.shape[1], len(votes)
    start = np.array([[Q.GOOD_START] * k] + [[Q.OWN_START if r == j else Q.OTHER_START for r in range(k)] for j in range(k)])
    first = np.array([Q.PRIOR_GOOD] + [(1 - Q.PRIOR_GOOD) / k] * k)
    table, prior = start, first
    seen = np.stack([votes == v for v in (-1, 0, 1)], 2).astype(float)

    def weights():
        like = np.log(prior)[None] + np.einsum("nrv,crv->nc", seen, np.log(table))
        like = np.exp(like - like.max(1)[:, None])
        return like / like.sum(1)[:, None]

    for _ in range(100):
        w = weights()
        new = (w.sum(0) + Q.WEIGHT * first) / (n + Q.WEIGHT)
        table = (np.einsum("nc,nrv->crv", w, seen) + Q.WEIGHT * start) / (w.sum(0) + Q.WEIGHT)[:, None, None]
        low, high = np.zeros((k + 1, k)), np.ones((k + 1, k))
        high[0] = Q.FALSE_ALARM
        low[np.arange(1, k + 1), np.arange(k)] = Q.OWN_LEAST
        bad = np.clip(table[:, :, 0], low, high)
        table = np.concatenate([bad[..., None], table[:, :, 1:] * ((1 - bad) / (1 - table[:, :, 0]))[..., None]], 2)
        moved, prior = np.abs(new - prior).max(), new
        if moved < 1e-7:
            break
    return weights()[:, 0]


def test_quality_rules(spark, table, stages):
    from pairsieve.llm import quality as Q

    docs = spark.read.parquet(f"{table}/documents.parquet")
    votes = [tuple(r) for r in Q.votes(Q.features(docs)).select("doc_id", *[f"v_{r}" for r in Q.RULES]).collect()]
    good = dict(zip([v[0] for v in votes], posterior(np.array([v[1:] for v in votes])), strict=True))
    got = {r.doc_id: r.p_good for r in Q.op4_quality(docs).collect()}
    assert got.keys() == good.keys() and all(math.isclose(got[i], good[i], abs_tol=1e-6) for i in got)
    want = [r for r in stages[0] if not brute_features(r[1])[-1] and good[r[0]] >= Q.GOOD_FROM]
    assert sorted(want) == sorted(stages[1]) and 0 < len(want) < len(stages[0])


def test_near_copies(stages):
    rows = sorted(stages[1])
    keep = {rows[i][0] for i in brute([r[:2] for r in rows])}
    assert sorted(stages[2]) == [r for r in rows if r[0] in keep] and len(keep) < len(rows)


def test_secrets(stages):
    from pairsieve.llm.secrets import EXAMPLE_OWNERS, EXAMPLE_REPOS

    def spans(t):
        out = [(a, k, b, t[a:b] if k else re.search(r"[A-Za-z0-9+/_.=-]+\Z", t[a:b])[0]) for a, k, b in brute_spans(t)]
        for m in GENERIC.finditer(t):
            if re.search("[0-9]", m[0]) and re.search("[A-Z]", m[0]) and re.search("[a-z]", m[0]):
                out.append((m.start(), 3, m.end(), m[0]))
        return sorted(out)

    owners, repos = defaultdict(set), defaultdict(set)
    for _, t, lang, source, _ in stages[2]:
        for *_, v in spans(t):
            owners[v].add(source)
            repos[v].add((source, lang))
    want, masks = [], Counter()
    for i, t, lang, source, n in stages[2]:
        found = spans(t)
        example = lambda v: len(owners[v]) >= EXAMPLE_OWNERS and len(repos[v]) >= EXAMPLE_REPOS
        found = [s for s in found if s[1] < 3 or not example(s[3]) and not any(b[1] < 3 and b[0] < s[2] and s[0] < b[2] for b in found)]
        out, at = "", 0
        for a, k, b, v in found:
            if a >= at:
                out += t[at:a] + f"[{'EXAMPLE' if example(v) else 'SECRET'}:{NAMES[k]}]"
                masks[k, example(v)] += 1
            at = max(at, b)
        out += t[at:]
        want.append((i, out, lang, source, len(out) if found else n))
    assert sorted(want) == sorted(stages[3])
    assert masks[0, False] and masks[2, True] and masks[3, False]


def test_source_mix(stages):
    from pairsieve.llm.mixing import ORACLE

    con = duckdb.connect()
    con.execute("CREATE TABLE documents (doc_id BIGINT, text VARCHAR, lang VARCHAR, source VARCHAR, n_chars BIGINT)")
    con.executemany("INSERT INTO documents VALUES (?, ?, ?, ?, ?)", stages[3])
    times = {r[0]: r[4] // r[1] for r in con.execute(ORACLE).fetchall()}
    assert Counter(stages[4]) == Counter({r: times[r[0]] for r in stages[3] if times[r[0]]})
    assert all(len(WORD.findall(r[1])) for r in stages[3]) and len({*times.values()}) > 1


def test_packing(stages):
    from pairsieve import _tokenizer_assets
    from tokenizers import Tokenizer

    plain = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    want = Counter()
    for i, t, *_ in stages[4]:
        ids = np.array([*plain.encode(t, add_special_tokens=False).ids, 0], "<u4")
        cuts = [0, *range(len(ids) % 2048 or 2048, len(ids) + 1, 2048)]
        want.update((i, k, a, b - a, zlib.crc32(ids[a:b].tobytes())) for k, (a, b) in enumerate(zip(cuts, cuts[1:], strict=False)))
    assert Counter(r[:5] for r in stages[5]) == want
    fill = defaultdict(int)
    for *_, length, _, name, offset in sorted(stages[5], key=lambda r: r[5:]):
        assert offset == fill[name]
        fill[name] += length
    assert max(fill.values()) <= 2048 and len(fill) <= -(-sum(k[3] * n for k, n in want.items()) // 2048) + 2


def test_run_is_its_stages(spark, table, stages):
    import corpus_pipeline as c

    assert Counter(tuple(r)[:5] for r in c.run(spark, table).collect()) == Counter(r[:5] for r in stages[5])
