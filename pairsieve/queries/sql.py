"""SQL text of the workload settings for DuckDB, written from the definitions and not from the engine's plans."""

from __future__ import annotations

WORDS = r"regexp_extract_all(lower({c}), '[\p{{L}}\p{{N}}]+')"


def blocks(name: str) -> str:
    """CTEs b(k, e, side) and st(k, size) of a setting, blocks cleaned."""
    side = "doc_id % 2" if name in ("S1", "S3") else "0"
    docs = f"SELECT DISTINCT doc_id AS e, {side} AS side, unnest({WORDS.format(c='text')}) AS k FROM documents"
    lines = f"SELECT DISTINCT e, side, k FROM (SELECT doc_id AS e, {side} AS side, unnest(string_split(text, chr(10))) AS k FROM documents) WHERE length(k) >= 20"
    part = "SELECT DISTINCT p_partkey AS e, p_partkey % 2 AS side, unnest(string_split(lower(concat_ws(' ', p_name, p_brand, p_type, 'size' || p_size)), ' ')) AS k FROM part"
    both = f"{docs} UNION ALL SELECT DISTINCT item_id AS e, 1 AS side, unnest({WORDS.format(c='text')}) AS k FROM benchmark"
    raw = {"S1": docs, "S2": part, "S3": lines, "S4": both, "S4d": docs, "S5": lines, "S6": docs, "S7": docs}[name]
    cap = {"S1": 30, "S4": 20, "S4d": 5, "S7": 50}.get(name)
    some = "n0 > 0 AND n1 > 0" if name in ("S1", "S2", "S3", "S4") else "n0 + n1 > 1"
    some += f" AND n0 + n1 <= {cap}" if cap else ""
    return (
        f"rb AS ({raw}), st AS (SELECT k, n0 + n1 AS size, n0, n1 FROM (SELECT k, count(*) FILTER (side = 0) AS n0, count(*) FILTER (side = 1) AS n1 FROM rb GROUP BY k) WHERE {some}), "
        "b AS (SELECT rb.k, rb.e, rb.side, st.size FROM rb JOIN st ON rb.k = st.k)"
    )


def pairs(name: str, o: str = "x.size") -> str:
    """The same and p(o, size, k, i, j), every offered pair."""
    on = "x.side = 0 AND y.side = 1" if name in ("S1", "S2", "S3", "S4") else "x.e < y.e"
    return f"{blocks(name)}, p AS (SELECT {o} AS o, x.size AS size, x.k AS k, x.e AS i, y.e AS j FROM b x JOIN b y ON x.k = y.k AND {on})"


def first(source: str = "p") -> str:
    """u(o, size, k, i, j): first occurrences."""
    return f"u AS (SELECT o, size, k, i, j FROM (SELECT *, row_number() OVER (PARTITION BY i, j ORDER BY o, k) AS rn FROM {source}) WHERE rn = 1)"


HALVES = "('0x' || substr(md5(i || ':' || j), 1, 14))::BIGINT AS ha, ('0x' || substr(md5(i || ':' || j), 15, 14))::BIGINT AS hb"


def bits(s: str, p: float) -> str:
    return f"ceil(1.44::DOUBLE * ({s}) * log2(1 / {p}::DOUBLE))::BIGINT"


def bloom(p: float, k: int, shards: int | None = None, m: int | None = None) -> str:
    """acc(o, k, i, j): first touchers of each position, over p."""
    n = shards or 1
    shard = f"('0x' || substr(md5(i || ':' || j), 29, 4))::BIGINT % {n}" if shards else "0"
    return (
        f"mm AS (SELECT {f'{m}::BIGINT AS m' if m else bits(f'count(*)::DOUBLE / {n}', p) + ' AS m FROM p'}), h AS (SELECT o, k, i, j, {shard} AS sh, {HALVES} FROM p), "
        f"t AS (SELECT o, k, i, j, sh, (ha + q * hb) % m AS pos FROM h, mm, range({k}) r(q)), "
        "acc AS (SELECT DISTINCT o, k, i, j FROM (SELECT *, row_number() OVER (PARTITION BY sh, pos ORDER BY o, k, i, j) AS rn FROM t) WHERE rn = 1)"
    )


def scalable(s0: float, p0: float, n: int, theta: float = 0.9, sigma: int = 2, tightening: str = "geometric", rule: str = "fill", shards: int | None = None) -> str:
    """acc(o, k, i, j) of a list of n filters by shard, one group of CTEs a stage; sp(stages, bits) of the lists, all shards together."""
    from ..functions.bloom import hashes

    shard = f"('0x' || substr(md5(i || ':' || j), 29, 4))::BIGINT % {shards}" if shards else "0"
    out = [first(), f"v AS (SELECT *, {shard} AS sh FROM u)", f"w AS (SELECT *, row_number() OVER (PARTITION BY sh ORDER BY o, k, i, j) AS n, {HALVES} FROM v)", "c0 AS (SELECT sh, n, ha, hb FROM w)"]
    for i in range(n):
        p = p0 * theta ** (i if tightening == "geometric" else max(0, i - 1))
        k, lit = hashes(p), f"CAST('{p!r}' AS DOUBLE)"
        s = f"{s0!r}::DOUBLE * count(*) / {shards or 1} * {sigma ** i}"
        full = f"m * pow({lit}, 1.0 / {k})" if rule == "fill" else f"(SELECT {s} FROM p)"
        weight = "count(*)" if rule == "fill" else "1"
        out += [
            f"m{i} AS (SELECT ceil(1.44::DOUBLE * ({s}) * log2(1 / {lit}))::BIGINT AS m FROM p)",
            f"t{i} AS (SELECT DISTINCT sh, n, (ha % m + q * (hb % m)) % m AS pos FROM c{i}, m{i}, range({k}) r(q))",
            f"f{i} AS (SELECT sh, pos, min(n) AS n FROM t{i} GROUP BY sh, pos)",
            f"r{i} AS (SELECT sh, n, sum(g) OVER (PARTITION BY sh ORDER BY n) AS run FROM (SELECT sh, n, {weight} AS g FROM f{i} GROUP BY sh, n))",
            f"x{i} AS (SELECT sh, coalesce(min(n) FILTER (run >= {full}), 1::BIGINT << 60) AS cut FROM r{i}, m{i} GROUP BY sh)",
            f"g{i} AS (SELECT f{i}.* FROM f{i} JOIN x{i} ON f{i}.sh = x{i}.sh WHERE n <= cut)",
            f"a{i} AS (SELECT DISTINCT sh, n FROM g{i})",
            f"e{i} AS (SELECT t.sh, t.n FROM t{i} t LEFT JOIN g{i} g ON g.sh = t.sh AND g.pos = t.pos GROUP BY t.sh, t.n HAVING count(*) > count(g.pos))",
            f"c{i + 1} AS (SELECT c.* FROM c{i} c JOIN x{i} ON c.sh = x{i}.sh JOIN e{i} e ON e.sh = c.sh AND e.n = c.n WHERE c.n > cut)",
        ]
    got = " UNION ALL ".join(f"SELECT sh, n FROM a{i}" for i in range(n))
    # the next filter is there once one is full
    opened = " UNION ALL ".join(["SELECT 0 AS st, sh FROM (SELECT DISTINCT sh FROM w)", *[f"SELECT {i + 1} AS st, sh FROM x{i} WHERE cut < 1::BIGINT << 60" for i in range(n - 1)]])
    sizes = " UNION ALL ".join(f"SELECT {i} AS st, m FROM m{i}" for i in range(n))
    return ", ".join(out) + f", ga AS ({got}), acc AS (SELECT o, k, i, j FROM w SEMI JOIN ga ON w.sh = ga.sh AND w.n = ga.n), sp AS (SELECT max(st) + 1 AS stages, sum(m)::BIGINT AS bits, sum((m + 7) // 8)::BIGINT AS bytes FROM ({opened}) op JOIN ({sizes}) sz USING (st))"


def truth(name: str = "S5", t: float = 0.5) -> str:
    """tr(i, j) by comparing all pairs of word lists."""
    if name == "S4":
        return (
            f"wd AS (SELECT doc_id AS e, list_distinct({WORDS.format(c='text')}) AS w FROM documents), wi AS (SELECT item_id AS e, list_distinct({WORDS.format(c='text')}) AS w FROM benchmark), "
            "tr AS (SELECT wd.e AS i, wi.e AS j FROM wd, wi WHERE len(list_intersect(wd.w, wi.w)) >= 0.9 * len(wi.w))"
        )
    on = "x.e % 2 = 0 AND y.e % 2 = 1" if name in ("S1", "S3") else "x.e < y.e"
    return (
        f"tw AS (SELECT DISTINCT doc_id AS e, unnest({WORDS.format(c='text')}) AS w FROM documents), tn AS (SELECT e, count(*) AS n FROM tw GROUP BY e), "
        f"tc AS (SELECT x.e AS i, y.e AS j, count(*) AS c FROM tw x JOIN tw y ON x.w = y.w AND {on} GROUP BY x.e, y.e), "
        f"tr AS (SELECT i, j FROM tc JOIN tn a ON a.e = i JOIN tn b ON b.e = j WHERE c >= {t} * (a.n + b.n - c))"
    )
