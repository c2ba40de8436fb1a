"""Secret scanning with corpus-wide ownership frequency; DataFrame functions only.

Three base patterns (assign, access, hex) are always reported. A fourth kind, ``generic``, holds token-like runs of
mixed letters and digits. Every candidate's hash is counted over the whole corpus by distinct repositories and
owners: one that many owners hold is a widely copied example, one that stays with few is taken for a live
credential. Generic candidates become spans only when they look live; base spans get the verdict beside them.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .store import bounded, written

#: The patterns of the base kinds, in the order in which ties are listed.
ASSIGN = r"""(?i)(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]{16,}"
HEX = r"[0-9a-f]{24,}"
GENERIC = r"(?<![A-Za-z0-9+/_=-])(?=[A-Za-z+/_=-]*+[0-9])(?=[a-z0-9+/_=-]*+[A-Z])(?=[A-Z0-9+/_=-]*+[a-z])[A-Za-z0-9+/_=-]{20,}"
KINDS = ("assign", "access", "hex", "generic")
#: A value is an example once it is seen with at least so many owners and in at least so many repositories.
EXAMPLE_OWNERS = 5
EXAMPLE_REPOS = 8


def _spans(text: Column, pattern: str, kind: int, gate: Column, least_group: int = 0) -> Column:
    """array<struct(start, kind, end, value)> of the leftmost non-overlapping matches, in code points.

    Matches and the gaps between them alternate, so positions are running sums of their lengths.
    """
    found = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    value = F.regexp_extract_all(text, F.lit(pattern), F.lit(2)) if least_group else found
    gaps = F.split(text, pattern, -1)
    zero = F.struct(
        F.lit(0).alias("at"),
        F.expr("cast(array() as array<struct<start:int,kind:int,end:int,value:string>>)").alias("out"),
    )
    parts = F.zip_with(found, value, lambda f, v: F.struct(f.alias("f"), v.alias("v")))
    parts = F.zip_with(parts, F.slice(gaps, 1, F.greatest(F.size(gaps) - 1, F.lit(0))), lambda p, g: F.struct(p.f.alias("f"), p.v.alias("v"), F.length(g).alias("g")))

    def step(acc, p):
        start = acc.at + p.g
        end = start + F.length(p.f)
        one = F.array(F.struct(start.alias("start"), F.lit(kind).alias("kind"), end.alias("end"), p.v.alias("value")))
        return F.struct(end.alias("at"), F.concat(acc.out, one).alias("out"))

    out = F.aggregate(parts, zero, step, lambda acc: acc.out)
    if least_group:
        out = F.filter(out, lambda s: F.length(s.value) >= least_group)
    return F.when(gate, out).otherwise(zero.out)


def candidates(docs: DataFrame, owner: str = "source", repo: tuple[str, ...] = ("source", "lang")) -> DataFrame:
    """One row per row of docs with all candidate spans; texts are read once and not kept."""
    text = F.coalesce(F.col("text"), F.lit(""))
    low = F.lower(text)
    words = ("password", "passwd", "secret", "token", "api_key", "apikey")
    assigns = low.contains(words[0])
    for w in words[1:]:
        assigns = assigns | low.contains(w)
    some = {
        0: (ASSIGN, assigns & text.rlike(ASSIGN), 6),
        1: (ACCESS, text.contains("AKIA") & text.rlike(ACCESS), 0),
        2: (HEX, text.rlike(HEX), 0),
        3: (GENERIC, text.rlike(r"[A-Za-z0-9+/_=-]{20}") & text.rlike(GENERIC), 0),
    }
    cols = [_spans(text, p, k, gate, least) for k, (p, gate, least) in some.items()]
    have = set(docs.columns)
    owner_col = F.col(owner) if owner in have else F.lit(None)
    repo_cols = [F.col(c) if c in have else F.lit(None) for c in repo]
    return docs.select(
        F.col("doc_id").cast("long").alias("doc_id"),
        F.monotonically_increasing_id().alias("row"),
        F.xxhash64("doc_id", "text").alias("content"),
        F.xxhash64(owner_col).alias("owner"),
        F.xxhash64(*repo_cols).alias("repo"),
        F.concat(*cols).alias("spans"),
    )


def ownership(found: DataFrame, owners: int = EXAMPLE_OWNERS, repos: int = EXAMPLE_REPOS) -> DataFrame:
    """(value_hash, n_owners, n_repos, example) of every candidate value in the corpus.

    Distinct triples come first, so a value that a third of all rows hold is reduced before anything is counted.
    """
    seen = found.select("owner", "repo", F.explode("spans.value").alias("v"))
    seen = seen.select(F.xxhash64("v").alias("value_hash"), "owner", "repo").distinct()
    out = seen.groupBy("value_hash", "owner").agg(F.count("*").alias("r")).groupBy("value_hash")
    out = out.agg(F.count("*").alias("n_owners"), F.sum("r").alias("n_repos"))
    return out.withColumn("example", (F.col("n_owners") >= owners) & (F.col("n_repos") >= repos))


def secret_spans(docs: DataFrame, owner: str = "source", repo: tuple[str, ...] = ("source", "lang"), owners: int = EXAMPLE_OWNERS, repos: int = EXAMPLE_REPOS) -> DataFrame:
    """(doc_id, row, spans): spans are structs (start, kind, end, value, example) ordered by start, then kind.

    Null texts count as empty; every row of docs gives one row, also repeated ones; an empty table gives an empty
    one. A null owner is one more owner. Further columns are not read. Base spans are always kept, generic ones
    only while their value is no example and no base span overlaps them.
    """
    found = written(candidates(docs, owner, repo), "secrets")
    verdict = written(ownership(found, owners, repos), "owners")
    each = found.where(F.size("spans") > 0).select("row", F.explode("spans").alias("s"))
    each = each.withColumn("value_hash", F.xxhash64("s.value")).join(bounded(verdict), "value_hash")
    each = each.groupBy("row").agg(
        F.array_sort(F.collect_list(F.struct("s.start", "s.kind", "s.end", "s.value", "example", "n_owners", "n_repos"))).alias("spans")
    )

    def free(s, x):
        base = F.filter(x, lambda b: (b.kind < 3) & (b.start < s.end) & (b.end > s.start))
        return F.size(base) == 0

    each = each.withColumn("spans", F.filter("spans", lambda s: (s.kind < 3) | (~s.example & free(s, F.col("spans")))))
    empty = F.expr("cast(array() as array<struct<start:int,kind:int,end:int,value:string,example:boolean,n_owners:bigint,n_repos:bigint>>)")
    return found.select("doc_id", "row", "content").join(each, "row", "left").select("doc_id", "row", "content", F.coalesce("spans", empty).alias("spans"))


def listed(spans: Column) -> Column:
    names = F.array(*[F.lit(k) for k in KINDS])
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", F.get(names, s.kind), s.start, s.end)), ",")


def op3_secrets(docs: DataFrame) -> DataFrame:
    """secret_spans as counts, a digest of the base spans, and a list of all spans."""
    spans = F.col("spans")
    n = lambda k: F.size(F.filter(spans, lambda s: s.kind == k)).cast("long")
    return secret_spans(docs).select(
        "doc_id",
        n(0).alias("n_assign"),
        n(1).alias("n_access"),
        n(2).alias("n_hex"),
        F.sha2(listed(F.filter(spans, lambda s: s.kind < 3)), 256).alias("base_sha256"),
        listed(spans).alias("spans"),
        F.size(F.filter(spans, lambda s: ~s.example)).cast("long").alias("n_live"),
        F.size(F.filter(spans, lambda s: s.example)).cast("long").alias("n_example"),
    )


def redact(docs: DataFrame) -> DataFrame:
    """docs with every reported span replaced by ``[SECRET:kind]``, or ``[EXAMPLE:kind]`` for widely copied values.

    All rows stay, null texts as they are; n_chars, where there is such a column, is set to the new length. Overlapping
    spans are masked as one, under the first one's name. Rows equal in doc_id and text are masked alike; an empty
    table gives an empty one; other columns are kept whatever they are called. Rows without spans stay where they are
    while the keys of the others are few enough to broadcast.
    """
    cols = docs.columns
    spans = secret_spans(docs).where(F.size("spans") > 0).groupBy(F.col("content").alias("__key")).agg(F.first("spans").alias("__spans"))
    spans = written(spans, "masks")
    names = F.array(*[F.lit(k) for k in KINDS])
    text = F.col("text")

    def step(acc, s):
        label = F.concat(F.when(s.example, F.lit("[EXAMPLE:")).otherwise(F.lit("[SECRET:")), F.get(names, s.kind), F.lit("]"))
        gap = F.substring(text, acc.at + 1, F.greatest(s.start - acc.at, F.lit(0)))
        return F.when(s.start >= acc.at, F.struct(s.end.alias("at"), F.concat(acc.out, gap, label).alias("out"))).otherwise(
            F.struct(F.greatest(acc.at, s.end).alias("at"), acc.out.alias("out"))
        )

    zero = F.struct(F.lit(0).alias("at"), F.lit("").alias("out"))
    masked = F.aggregate("__spans", zero, step, lambda acc: F.concat(acc.out, F.substring(text, acc.at + 1, F.length(text))))
    keyed = docs.withColumn("__key", F.xxhash64("doc_id", "text"))
    some = bounded(spans.select("__key"))
    out = keyed.join(some, "__key", "left_semi").join(spans, "__key").withColumn("text", masked)
    if "n_chars" in cols:
        out = out.withColumn("n_chars", F.length("text").cast(dict(docs.dtypes)["n_chars"]))
    return keyed.join(some, "__key", "left_anti").select(*cols).unionByName(out.select(*cols))
