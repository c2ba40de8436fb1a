"""Best-fit packing of tokenised documents, certified by lower bounds from dual feasible functions.

Pieces are dealt to partitions of bounded size; each packs its own best-fit decreasing and compares its bins with a
lower bound. Where they meet, the packing of that partition is optimal, and all but its emptiest bin is done, which may
yet be shared with other partitions. Partitions with a gap release more of their emptiest bins. What is released is a
common pool, which is dealt anew to fewer partitions and packed again, until it fits one.
"""

from __future__ import annotations

import functools
import re
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .store import text_batches, written

CAPACITY = 2048
#: Pieces that one partition packs, and rounds of exchange after the first packing.
GROUP = 8192
ROUNDS = 8
#: Partitions that groups are dealt to at most; beyond it a task packs several, one after another.
MOST_TASKS = 1 << 14
#: Texts of these characters only, without very long runs, go to the faster of two encoders with equal ids.
PLAIN = re.compile(r"[\x00-ɏ‐-‧€]*\Z")
RUN = re.compile(r"\s{256}|[^\W\d_]{4096}|\d{4096}|[^\w\s]{4096}")


class Encoder:
    """Ids of byte_bpe_50k.json, as ``tokenizers`` gives them without added special tokens; one that a text itself
    spells out is that token.

    Most texts go to ``tiktoken``, built from the same file's vocabulary, whose merges are the same and several times
    faster; texts that spell a special token, and those with other scripts or very long runs, where character
    classes or limits of the two might differ, go to ``tokenizers`` itself. The ids are equal either way.
    """

    def __init__(self, path: str | None = None):
        import json

        from pairsieve import _tokenizer_assets
        import tiktoken
        path = path or _tokenizer_assets.path("byte_bpe_50k.json")
        self.path = path
        with open(path, encoding="utf-8") as f:
            whole = json.load(f)
        model = whole["model"]
        self.special = [t["content"] for t in whole.get("added_tokens", [])]
        # the byte alphabet of byte-level BPE: printable bytes stand for themselves, the others follow from U+0100
        printable = [*range(33, 127), *range(161, 173), *range(174, 256)]
        rest = [b for b in range(256) if b not in set(printable)]
        byte = {chr(b): b for b in printable} | {chr(256 + i): b for i, b in enumerate(rest)}
        ranks = {bytes(byte[c] for c in token): i for token, i in model["vocab"].items() if all(c in byte for c in token) and token not in self.special}
        self.fast = tiktoken.Encoding("plain", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})

    @functools.cached_property
    def slow(self):
        from tokenizers import Tokenizer

        return Tokenizer.from_file(self.path)

    def ids(self, text: str) -> list[int]:
        if PLAIN.match(text) and not RUN.search(text) and not any(t in text for t in self.special):
            return self.fast.encode_ordinary(text)
        return self.slow.encode(text, add_special_tokens=False).ids


def pieces(docs: DataFrame, capacity: int = CAPACITY, path: str | None = None, tokens: bool = False) -> DataFrame:
    """(doc_id, piece, start, length, ids_crc32[, ids]) of every document with its end id 0 appended.

    Documents longer than the capacity are cut from the end, so all pieces but the first are full. Null texts are
    empty and give one piece, the end id alone.
    """
    schema = "doc_id long, piece int, start long, length long, ids_crc32 long" + (", ids array<int>" if tokens else "")

    def run(batches):
        enc = Encoder(path)
        for b in batches:
            rows: list[list] = [[] for _ in range(6 if tokens else 5)]
            for doc, text in zip(b.column(0).to_pylist(), b.column(1), strict=True):
                ids = np.array([*enc.ids(text.as_py() or ""), 0], "<u4")
                first = len(ids) % capacity or capacity
                cuts = [0, *range(first, len(ids) + 1, capacity)]
                for k, (x, y) in enumerate(zip(cuts, cuts[1:], strict=False)):
                    got = (doc, k, x, y - x, zlib.crc32(ids[x:y].tobytes())) + ((ids[x:y].tolist(),) if tokens else ())
                    for col, v in zip(rows, got, strict=True):
                        col.append(v)
            types = [pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.list_(pa.int32())]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(rows, types, strict=False)], names=[x.split()[0] for x in schema.split(", ")])

    return text_batches(docs).select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, schema)


def best_fit_decreasing(lengths: np.ndarray, capacity: int = CAPACITY) -> tuple[np.ndarray, np.ndarray, int]:
    """(bin, offset, number of bins): longest first, each into the fullest bin that still holds it."""
    order = np.argsort(-lengths, kind="stable")
    where, offset = np.empty(len(lengths), np.int64), np.empty(len(lengths), np.int64)
    room: list[list[int]] = [[] for _ in range(capacity + 1)]  # open bins by free space
    some, n = 0, 0  # bit r of some: there is a bin with r free
    for i, size in zip(order.tolist(), lengths[order].tolist(), strict=True):
        fits = some >> size
        if fits:
            free = size + (fits & -fits).bit_length() - 1
            b = room[free].pop()
            if not room[free]:
                some &= ~(1 << free)
        else:
            free, b, n = capacity, n, n + 1
        where[i], offset[i] = b, capacity - free
        room[free - size].append(b)
        some |= 1 << (free - size)
    return where, offset, n


def lower_bound(lengths: np.ndarray, capacity: int = CAPACITY) -> int:
    """The largest bound of two families of dual feasible functions; with parameter 0 the first is total size / capacity.

    One drops pieces up to a limit and counts those over capacity - limit as whole bins; the other rounds a piece
    up to multiples of 1/k where (k + 1) * length is no multiple of the capacity.
    """
    if not len(lengths):
        return 0
    sizes, count = np.unique(lengths, return_counts=True)
    best = 0
    for limit in [0, *sizes[sizes <= capacity // 2].tolist()]:
        big = sizes > capacity - limit
        mid = (sizes >= limit) & ~big
        best = max(best, int(count[big].sum()) + -(-int((sizes * count)[mid].sum()) // capacity))
    for k in range(1, 21):
        x = (k + 1) * sizes
        value = np.where(x % capacity == 0, sizes * k, (x // capacity) * capacity)
        best = max(best, -(-int((value * count).sum()) // (k * capacity)))
    return best


COLS = ["doc_id", "piece", "start", "length", "ids_crc32"]


def _packed(rows: DataFrame, groups: int, seed: int, capacity: int) -> DataFrame:
    """rows(COLS, row) dealt to groups by a hash of row and packed; adds sequence_id, offset and open.

    A sequence is called by the row at its start, so names never collide, however many there are.
    """
    schema = "doc_id long, piece int, start long, length long, ids_crc32 long, row long, sequence_id long, offset long, open boolean"
    names = [x.split()[0] for x in schema.split(", ")]

    def pack(table: pa.Table) -> pa.Table:
        table = table.drop_columns("grp").sort_by([("length", "descending"), *((c, "ascending") for c in ("doc_id", "piece", "ids_crc32", "row"))])
        size = table["length"].to_numpy()
        where, offset, n = best_fit_decreasing(size, capacity)
        fill = np.bincount(where, size, n).astype(np.int64)
        gap = n - lower_bound(size, capacity)
        release = max(4 * gap, n // 4) if gap else 1
        free = np.zeros(n, bool)
        free[np.argsort(fill, kind="stable")[:release]] = True
        free &= fill < capacity
        first = np.empty(n, np.int64)
        first[where[offset == 0]] = table["row"].to_numpy()[offset == 0]
        for name, col in (("sequence_id", first[where]), ("offset", offset), ("open", free[where])):
            table = table.append_column(name, pa.array(col))
        return table.select(names)

    def run(batches):
        held, now = [], None
        for b in batches:
            grp = b.column(len(COLS) + 1).to_numpy()
            for x, y in zip(*(lambda c: (np.append(0, c), np.append(c, len(grp))))(np.nonzero(np.diff(grp))[0] + 1), strict=True):
                if y > x:
                    if held and grp[x] != now:
                        yield from pack(pa.Table.from_batches(held)).to_batches()
                        held = []
                    held.append(b.slice(int(x), int(y - x)))
                    now = grp[x]
        if held:
            yield from pack(pa.Table.from_batches(held)).to_batches()

    grp = F.pmod(F.xxhash64("row", F.lit(seed)), F.lit(groups)).cast("int")
    tasks = min(groups, MOST_TASKS)
    dealt = rows.select(*COLS, "row", grp.alias("grp")).repartitionById(tasks, F.pmod("grp", F.lit(tasks))).sortWithinPartitions("grp")
    return dealt.mapInArrow(run, schema)


def packed(parts: DataFrame, capacity: int = CAPACITY, group: int = GROUP, rounds: int = ROUNDS) -> DataFrame:
    """Adds sequence_id and offset to pieces; parts(COLS, row) must be a written table, row unique.

    Full pieces are sequences of their own. The rest is packed as described above; what a round leaves open is
    exchanged until it fits a single partition, nothing is open, or the rounds are used up. Groups are dealt by row,
    so they stay even where ids repeat or are missing. An empty table gives an empty one.
    """
    cols = [*COLS, "sequence_id", "offset"]
    out = parts.where(F.col("length") >= capacity).select(*COLS, F.col("row").alias("sequence_id"), F.lit(0).cast("long").alias("offset"))
    pool = parts.where(F.col("length") < capacity)
    for k in range(rounds + 1):
        n = pool.count()
        if not n and k:
            break
        groups = max(1, -(-n // group))
        now = written(_packed(pool, groups, k, capacity), "packed")
        last = k == rounds or groups == 1
        out = out.unionByName((now if last else now.where("NOT open")).select(*cols))
        if last:
            break
        pool = now.where("open")
    return out


def pack_documents(docs: DataFrame, capacity: int = CAPACITY, path: str | None = None) -> DataFrame:
    """(doc_id, piece, start, length, ids_crc32, sequence_id, offset) for all of docs(doc_id, text, ...).

    Repeated rows are packed each; rows without doc_id too; an empty table gives an empty one; other columns are not
    read. Texts are tokenised once; only piece lengths move between machines.
    """
    return packed(written(pieces(docs, capacity, path).withColumn("row", F.monotonically_increasing_id()), "pieces"), capacity)


def op2_packing(docs: DataFrame) -> DataFrame:
    """pack_documents at its defaults."""
    return pack_documents(docs)


def sequences(docs: DataFrame, capacity: int = CAPACITY, path: str | None = None) -> DataFrame:
    """(sequence_id, ids, doc_ids): the packed token sequences themselves, for a trainer's sink.

    A row for every sequence of pack_documents, which says what becomes of nulls and repeats; an empty table gives none.
    """
    plan = written(pack_documents(docs, capacity, path), "plan")
    ids = pieces(docs, capacity, path, tokens=True).select("doc_id", "piece", "ids_crc32", "ids").dropDuplicates(["doc_id", "piece", "ids_crc32"])
    ids = ids.toDF("__doc", "__piece", "__crc", "ids")
    on = F.col("doc_id").eqNullSafe(F.col("__doc")) & (F.col("piece") == F.col("__piece")) & (F.col("ids_crc32") == F.col("__crc"))
    both = plan.join(ids, on).groupBy("sequence_id")
    both = both.agg(F.array_sort(F.collect_list(F.struct("offset", "doc_id", "ids"))).alias("x"))
    return both.select("sequence_id", F.flatten("x.ids").alias("ids"), F.col("x.doc_id").alias("doc_ids"))
