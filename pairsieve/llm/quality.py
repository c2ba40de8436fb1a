"""Quality rules as weak supervision; DataFrame functions only.

Each rule votes good or bad, or abstains. The votes of all documents are counted by pattern, of which there is a
fixed number; expectation-maximisation on those counts estimates every rule's accuracy and the share of good
documents, and the posterior of a pattern decides for all documents that show it.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .store import written

#: The characters counted as symbols.
SYMBOLS = "#*$%&|<>"
#: A word of symbols and punctuation alone.
BARE = r"(?<![^\x20\x09-\x0D])[#*$%&|<>=_~^+.,;:!?/-]+(?![^\x20\x09-\x0D])"
RULES = ("words", "word_length", "symbols", "letters", "shouting", "marks", "lines", "repeats", "variety", "bare")
GOOD_FROM = 0.5


def features(docs: DataFrame, keep: tuple[str, ...] = ()) -> DataFrame:
    """keep, then (doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, n_lines, n_upper,
    n_letters, n_marks, n_distinct, n_bare) of whole texts.

    Null texts have no words. A document is handled in its own row, without a shuffle: 3-word windows become
    hashes, and only where some hash occurs twice are they sorted with their positions, so that equal windows are
    neighbours and the covered words are a running sum over the sorted positions.
    """
    text = F.coalesce(F.col("text"), F.lit(""))
    # blanks of one kind, so that the split needs no regular expression; empty pieces between two of them go
    words = F.array_remove(F.split(F.regexp_replace(text, r"[\x09-\x0D]", " "), " "), "")
    lines = F.filter(F.split(text, "\n"), lambda x: x.rlike(r"[^\x20\x09-\x0D]"))
    kept = F.struct(*[F.col(f"`{c}`") for c in keep]) if keep else F.lit(None).cast("int")
    one = docs.select(kept.alias("row"), F.col("doc_id").cast("long").alias("doc_id"), text.alias("text"), words.alias("w"))
    grams = F.when(
        F.size("w") >= 3,
        F.transform(F.sequence(F.lit(0), F.size("w") - 3), lambda i: F.xxhash64(F.get("w", i), F.get("w", i + 1), F.get("w", i + 2))),
    ).otherwise(F.expr("cast(array() as array<bigint>)"))
    without = lambda pattern: F.length(text) - F.length(F.regexp_replace(text, pattern, ""))
    two = one.select(
        "row",
        "doc_id",
        F.size("w").cast("long").alias("n_words"),
        F.length(F.array_join("w", "")).cast("long").alias("word_chars"),
        without(f"[{SYMBOLS}]+").cast("long").alias("n_symbols"),
        without(r"\p{Lu}+").cast("long").alias("n_upper"),
        F.length(F.regexp_replace(text, r"\P{L}+", "")).cast("long").alias("n_letters"),
        without("[.!?]+").cast("long").alias("n_marks"),
        F.size(F.array_distinct("w")).cast("long").alias("n_distinct"),
        F.regexp_count(text, F.lit(BARE)).cast("long").alias("n_bare"),
        lines.alias("lines"),
        grams.alias("g"),
    )
    hashed = F.transform("g", lambda h, i: F.struct(h.alias("h"), i.alias("i")))
    ordered = F.array_sort(hashed)
    out = two.select(
        "row", "doc_id", "n_words", "word_chars", "n_symbols", "n_upper", "n_letters", "n_marks", "n_distinct", "n_bare",
        F.size("lines").cast("long").alias("n_lines"),
        (F.size("lines") - F.size(F.array_distinct("lines"))).cast("long").alias("n_dup_lines"),
        F.when(F.size(F.array_distinct("g")) == F.size("g"), F.lit(0)).otherwise(_covered(ordered)).cast("long").alias("n_repeat_words"),
    )
    return out if keep else out.drop("row")


def _covered(ordered: Column) -> Column:
    """Words in windows whose hash is next to an equal one; ordered: structs (h, i) by h, then i."""
    n = F.size(ordered)
    empty = F.struct(F.lit(0).cast("bigint").alias("h"), F.lit(-1).alias("i"))

    def paired(x):
        before = F.concat(F.array(empty), F.slice(x, 1, F.size(x) - 1))
        after = F.concat(F.slice(x, 2, F.size(x) - 1), F.array(empty))
        near = F.zip_with(before, after, lambda a, b: F.struct(a.alias("a"), b.alias("b")))
        marked = F.zip_with(x, near, lambda c, p: F.when(((p.a.i >= 0) & (p.a.h == c.h)) | ((p.b.i >= 0) & (p.b.h == c.h)), c.i))
        return F.sort_array(F.filter(marked, lambda i: i.isNotNull()))

    def spread(p):
        after = F.concat(F.slice(p, 2, F.size(p) - 1), F.array(F.lit(2**30)))
        return F.aggregate(F.zip_with(p, after, lambda a, b: F.least(b - a, F.lit(3))), F.lit(0), lambda s, d: s + d)

    # transform over a one-element array evaluates its element once, however often the body names it
    positions = F.get(F.transform(F.array(ordered), paired), 0)
    return F.when(n > 1, F.get(F.transform(F.array(positions), spread), 0)).otherwise(F.lit(0))


def votes(f: DataFrame) -> DataFrame:
    """Adds one column a rule: 1 good, -1 bad, 0 no opinion."""
    words = F.greatest(F.col("n_words"), F.lit(1))
    chars = F.greatest(F.col("word_chars"), F.lit(1))

    def rule(good, bad):
        return F.when(bad, -1).when(good, 1).otherwise(0).cast("tinyint")

    length, symbols, upper = F.col("word_chars") / words, F.col("n_symbols") / words, F.col("n_upper") / chars
    dup, rep = F.col("n_dup_lines") / F.greatest("n_lines", F.lit(1)), F.col("n_repeat_words") / words
    cols = {
        "words": rule(F.col("n_words") >= 100, F.col("n_words") < 50),
        "word_length": rule(length.between(3, 9), (length < 2) | (length > 20)),
        "symbols": rule(symbols <= 0.02, symbols > 0.2),
        "shouting": rule(upper <= 0.1, upper > 0.4),
        "letters": rule(F.col("n_letters") >= 0.8 * chars, F.col("n_letters") < 0.75 * chars),
        "marks": rule(F.col("n_marks") <= 0.4 * words, F.col("n_marks") > 0.8 * words),
        # distinct words grow about with the root of a text's length
        "variety": rule(F.col("n_distinct") >= 5 * F.sqrt(words), F.col("n_distinct") < 4 * F.sqrt(words)),
        "bare": rule(F.col("n_bare") <= 0.05 * words, F.col("n_bare") > 0.2 * words),
        "lines": rule(dup <= 0.05, dup > 0.5),
        "repeats": rule(rep <= 0.1, rep > 0.4),
    }
    return f.withColumns({f"v_{k}": cols[k] for k in RULES})


#: Where the fit starts: probabilities of (bad vote, none, good vote) on good documents, on bad documents of the kind
#: that a rule is for, and on bad documents of another kind; and the share of good documents.
GOOD_START, OWN_START, OTHER_START = (0.01, 0.24, 0.75), (0.9, 0.05, 0.05), (0.1, 0.2, 0.7)
PRIOR_GOOD = 0.9
#: Pseudo-documents by which the start is kept in every estimate.
WEIGHT = 20.0
#: The rules are written so that hardly any good document gets a bad vote, and each finds most bad documents of its own
#: kind; the fit holds them to that. Without it, junk that trips few rules would pass for a habit of good documents.
FALSE_ALARM, OWN_LEAST = 0.02, 0.5


def fit(counts: dict[tuple[int, ...], int], rounds: int = 100) -> tuple[list[float], list[list[tuple[float, ...]]]]:
    """(prior[class], p[class][rule] of votes -1, 0, 1) by expectation-maximisation; class 0 is good, class r + 1 bad as rule r tells.

    counts: documents by vote pattern. Bad documents come in kinds that trip different rules, so each rule has a
    class of its own; the rules' votes are taken as independent within a class.
    """
    k, total = len(RULES), sum(counts.values())
    start = [[GOOD_START] * k] + [[OWN_START if r == j else OTHER_START for r in range(k)] for j in range(k)]
    first = [PRIOR_GOOD] + [(1 - PRIOR_GOOD) / k] * k
    table, prior = start, first
    for _ in range(rounds if total else 0):
        weight = []
        for p, c in counts.items():
            like = [w * math.prod(t[r][v + 1] for r, v in enumerate(p)) for w, t in zip(prior, table, strict=True)]
            whole = sum(like)
            weight.append((p, [c * x / whole for x in like]))
        mass = [sum(w[y] for _, w in weight) for y in range(k + 1)]
        new = [(m + WEIGHT * f) / (total + WEIGHT) for m, f in zip(mass, first, strict=True)]
        table = []
        for y in range(k + 1):
            rows = []
            for r in range(k):
                votes = [sum(w[y] for p, w in weight if p[r] == v) for v in (-1, 0, 1)]
                x = [(n + WEIGHT * s) / (mass[y] + WEIGHT) for n, s in zip(votes, start[y][r], strict=True)]
                low, high = (0.0, FALSE_ALARM) if y == 0 else (OWN_LEAST if r == y - 1 else 0.0, 1.0)
                held = min(high, max(low, x[0]))
                rows.append((held, *(v * (1 - held) / (1 - x[0]) for v in x[1:])))
            table.append(rows)
        moved, prior = max(abs(a - b) for a, b in zip(new, prior, strict=True)), new
        if moved < 1e-7:
            break
    return prior, table


def quality(docs: DataFrame, good_from: float = GOOD_FROM) -> DataFrame:
    """Features, votes, posterior p_good and kept for every row of docs.

    kept is false where the base rule fails (under 50 words, or over half of the words in repeated windows), else
    whether p_good reaches good_from. Null or empty texts fail; an empty table gives an empty one; repeated rows
    are judged each; other columns are not read.
    """
    f = written(votes(features(docs)), "quality")
    return judged(f, f, good_from)


def judged(f: DataFrame, counted: DataFrame, good_from: float) -> DataFrame:
    """f with p_good and kept, from the vote patterns of counted."""
    names = [f"v_{r}" for r in RULES]
    counts = {tuple(r[:-1]): r[-1] for r in counted.groupBy(*names).agg(F.count("*")).collect()}  # at most 3 ** len(RULES) rows
    prior, table = fit(counts)

    def likelihood(y):
        out = F.lit(math.log(prior[y]))
        for name, p in zip(names, table[y], strict=True):
            out = out + F.when(F.col(name) < 0, math.log(p[0])).when(F.col(name) > 0, math.log(p[2])).otherwise(math.log(p[1]))
        return F.exp(out)

    good = likelihood(0)
    p_good = good / (good + sum((likelihood(y) for y in range(2, len(prior))), likelihood(1)))
    failed = (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))
    return f.select("*", failed.alias("base_failed"), p_good.alias("p_good")).withColumn("kept", ~F.col("base_failed") & (F.col("p_good") >= good_from))


def op4_quality(docs: DataFrame) -> DataFrame:
    """The base features and verdicts of quality()."""
    return quality(docs).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "p_good")


def quality_filter(docs: DataFrame, good_from: float = GOOD_FROM) -> DataFrame:
    """The rows of docs that are kept, with the columns of docs; what becomes of nulls, repeats and an empty table is as in quality().

    The rules run once: rows are written beside their votes, which are counted and then judged, so no text is
    shuffled or joined.
    """
    voted = votes(features(docs, tuple(docs.columns)))
    # a column that is not deterministic keeps the votes a projection of their own; merged, every rule would repeat its features
    voted = written(voted.select("row", "n_words", "n_repeat_words", *[f"v_{r}" for r in RULES]), "voted")
    return judged(voted, voted, good_from).where("kept").select("row.*")
