"""Exact Jaccard join of word-shingle sets in size-banded tiles with bitmap signatures.

1. A pass over all texts counts shingles in a table of fixed size; its counts make a global order of shingles,
   rare ones first, that travels to the workers (2 MB whatever the input). The order decides only how much work
   there is, never the result.
2. Documents with equal sets are one class, named by a 64-bit hash of the set and its size. A class puts the first
   ``n - ceil(t n) + 1`` shingles of its set, in that order, into tiles; two sets of similarity t share such a
   shingle. Within a tile sizes are banded: a pair whose sizes differ by more than the factor t has no look.
3. Pairs of a tile (see ``tiles``) are bounded from above by bit counts of hashed bitmaps, as arrays in the task,
   then by exact intersection of the sorted arrays of 64-bit shingle hashes, made anew from the texts in question.

Edge cases: a null or empty text, or one without words, has an empty set and links with nothing; fewer words than
a shingle are one shingle; every row is judged by its own text, so rows that share a doc_id (or a null one) but not
the set are not joined by that; a null doc_id is given back as null and names a class or a component only where no
row of it has an id; doc_id may be of any type that has an order; other columns are not read; an empty table gives
no rows. Shingles and sets are compared by 64-bit hashes.
"""

from __future__ import annotations

import math
import zlib
from collections.abc import Callable, Iterator
from fractions import Fraction

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from edge_credit.llm.support import cut, fresh_name, frugal, release, row_hash, semi_join, spread, stored
from edge_credit.llm.tiles import linked_groups
from edge_credit.llm.wordscan import WORD_BYTES, parts_of, run_hashes, span_hashes, word_spans

SLOTS = 1 << 21
PARTS = 128  # of the table, for its sum
PART = SLOTS // PARTS
BITS = 512
LOWER = np.array([b + 32 if 65 <= b <= 90 else b for b in range(256)], np.uint8)


class Shingler:
    """Sorted distinct 64-bit hashes of the word shingles of texts."""

    def __init__(self, words: int):
        self.words = words

    def sets(self, texts: pa.Array) -> Iterator[np.ndarray]:
        k = self.words
        for _, data, offsets in parts_of(texts):
            first, last = word_spans(WORD_BYTES[data], offsets)
            hashes = span_hashes(LOWER[data], first, last)
            ends = np.searchsorted(first, offsets[1:], "left")
            runs, start = run_hashes(hashes, k), 0
            for end in ends.tolist():
                n = end - start
                if n >= k:
                    yield np.unique(runs[start : end - k + 1])
                elif n:
                    yield np.array([xxhash.xxh3_64_intdigest(hashes[start:end].tobytes(), seed=n)], np.uint64)
                else:
                    yield hashes[:0]
                start = end


def slots(hashes: np.ndarray) -> np.ndarray:
    return (hashes >> np.uint64(43)).astype(np.int64)


def texts_of(documents: DataFrame) -> DataFrame:
    return documents.select("doc_id", row_hash("text").alias("h"), F.col("text").cast("string").alias("text"))


def set_name(s: np.ndarray) -> int | None:
    """A 64-bit name of a set; sets are told apart by it and their size. None for the empty set."""
    return xxhash.xxh3_64_intdigest(s.tobytes()) - (1 << 63) if len(s) else None


def by_thousands(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for at in range(0, batch.num_rows, 1024):
            yield batch.slice(at, 1024)


def shingle_order(documents: DataFrame, words: int) -> np.ndarray:
    """A class for each slot of the shingle table: four for each doubling of its count over all texts.

    A task sends its whole table, in parts and compressed, whatever it read; the parts are added up one by one. A
    shingle that m texts share stands out where m passes the spread of the counts, which is the root of their
    mean: what escapes has pairs, m * m, in proportion to the input.
    """

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own, counts, waiting, held = Shingler(words), np.zeros(SLOTS, np.int64), [], 0
        for batch in by_thousands(batches):
            sets = list(own.sets(batch.column("text")))
            waiting += sets
            held += sum(map(len, sets))
            if held >= SLOTS:
                counts += np.bincount(slots(np.concatenate(waiting)), minlength=SLOTS)
                waiting, held = [], 0
        if waiting:
            counts += np.bincount(slots(np.concatenate(waiting)), minlength=SLOTS)
        used = [i for i in range(PARTS) if counts[i * PART : (i + 1) * PART].any()]
        yield pa.RecordBatch.from_arrays([pa.array(used, pa.int32()), pa.array([zlib.compress(counts[i * PART : (i + 1) * PART].astype(np.uint32).tobytes(), 1) for i in used], pa.binary())], ["part", "counts"])

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total: dict[int, np.ndarray] = {}
        for batch in batches:
            for part, raw in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                total[part] = total.get(part, np.zeros(PART, np.int64)) + np.frombuffer(zlib.decompress(raw), np.uint32)
        classes = [np.ceil(4 * np.log2(np.maximum(t, 1))).astype(np.uint8).tobytes() for t in total.values()]
        yield pa.RecordBatch.from_arrays([pa.array(list(total), pa.int32()), pa.array(classes, pa.binary())], ["part", "classes"])

    sent = texts_of(documents).mapInArrow(frugal(count), "part int, counts binary")
    table = np.zeros(SLOTS, np.uint8)
    for row in spread(sent, "part").mapInArrow(frugal(add), "part int, classes binary").toLocalIterator():  # SLOTS bytes in all
        table[row.part * PART : (row.part + 1) * PART] = np.frombuffer(row.classes, np.uint8)
    return table


def bitmap(hashes: np.ndarray, wide: bool = False, least: int = BITS) -> bytes:
    """One bit for each hash: ``least`` bits, or ``wide``: four bits or more an element, so that long sets keep
    their bits apart."""
    width = max(least, 1 << (4 * len(hashes) - 1).bit_length()) if wide and len(hashes) else least
    bits = np.zeros(width // 8, np.uint8)
    at = hashes & np.uint64(width - 1)
    np.bitwise_or.at(bits, (at >> np.uint64(3)).astype(np.int64), np.uint8(1) << (at & np.uint64(7)).astype(np.uint8))
    return bits.tobytes()


def overlap_bound(a: bytes, b: bytes, n_a: int, n_b: int) -> int:
    """From above: every bit that only one bitmap has is an element that only that set has. The longer bitmap is
    folded to the length of the shorter one."""
    x, y = np.frombuffer(a, np.uint64), np.frombuffer(b, np.uint64)
    if len(x) != len(y):
        short = min(len(x), len(y))
        x, y = (np.bitwise_or.reduce(z.reshape(-1, short), axis=0) for z in (x, y))
    only_a, only_b = int(np.bitwise_count(x & ~y).sum()), int(np.bitwise_count(y & ~x).sum())
    return min(n_a - only_a, n_b - only_b)


def enough(shared: np.ndarray, n_a: np.ndarray, n_b: np.ndarray, share: Fraction) -> np.ndarray:
    """shared / union >= share, in whole numbers."""
    return share.denominator * shared >= share.numerator * (n_a + n_b - shared)


def class_rows(documents: DataFrame, words: int, share: Fraction, order: np.ndarray) -> DataFrame:
    """``doc_id, h, n, id, bits, wide, keys`` (name of the set, two bitmaps, and the shingles that open its tiles) of
    every row with a word."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = Shingler(words)
        for batch in by_thousands(batches):
            sets = list(own.sets(batch.column("text")))
            with_words = pa.array([len(s) > 0 for s in sets], pa.bool_())
            sets = [s for s in sets if len(s)]
            if not sets:
                continue
            keys = [s[np.argsort(order[slots(s)], kind="stable")[: len(s) - math.ceil(share * len(s)) + 1]].view(np.int64) for s in sets]
            flat = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum([len(k) for k in keys])]), pa.int32()), pa.array(np.concatenate(keys)))
            made = [pa.array([len(s) for s in sets], pa.int64()), pa.array([set_name(s) for s in sets], pa.int64()), pa.array([bitmap(s) for s in sets], pa.binary()), pa.array([bitmap(s, True) for s in sets], pa.binary()), flat]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id").filter(with_words), batch.column("h").filter(with_words), *made], ["doc_id", "h", "n", "id", "bits", "wide", "keys"])

    kind = documents.schema["doc_id"].dataType.simpleString()
    return texts_of(documents).mapInArrow(frugal(work), f"doc_id {kind}, h bigint, n bigint, id bigint, bits binary, wide binary, keys array<bigint>")


def sizes_and_names(documents: DataFrame, words: int) -> DataFrame:
    """``doc_id, h, n, id`` of every row; the name is null for an empty set."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = Shingler(words)
        for batch in by_thousands(batches):
            sets = list(own.sets(batch.column("text")))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("h"), pa.array([len(s) for s in sets], pa.int64()), pa.array([set_name(s) for s in sets], pa.int64())], ["doc_id", "h", "n", "id"])

    kind = documents.schema["doc_id"].dataType.simpleString()
    return texts_of(documents).mapInArrow(frugal(work), f"doc_id {kind}, h bigint, n bigint, id bigint")


def may_link(share: Fraction) -> Callable[[dict[str, np.ndarray], np.ndarray, np.ndarray], np.ndarray]:
    """The bound on two rows of a tile: by sizes and bit counts."""

    def fits(x: dict[str, np.ndarray], a: np.ndarray, b: np.ndarray) -> np.ndarray:
        n, m, bits = x["n"][a], x["n"][b], x["bits"]
        ok = np.minimum(n, m) * share.denominator >= np.maximum(n, m) * share.numerator
        at = np.flatnonzero(ok)
        if len(at):
            p, q = bits[a[at]], bits[b[at]]
            only_p, only_q = (np.bitwise_count(z).sum(axis=1, dtype=np.int64) for z in (p & ~q, q & ~p))
            ok[at] = enough(np.minimum(n[at] - only_p, m[at] - only_q), n[at], m[at], share)
        return ok

    return fits


def near_sets(share: Fraction) -> Callable[[list[bytes]], Callable[[int, np.ndarray], np.ndarray]]:
    """The same bound on all sets of a bundle, with bitmaps as wide as its sets ask for."""

    def prepare(sets: list[bytes]) -> Callable[[int, np.ndarray], np.ndarray]:
        own = [np.frombuffer(s, np.uint64) for s in sets]
        width = min(1 << 16, max(BITS, 1 << (16 * max(map(len, own)) - 1).bit_length()))
        x = {"n": np.array([len(s) for s in own]), "bits": np.frombuffer(b"".join(bitmap(s, least=width) for s in own), np.uint64).reshape(len(own), -1)}
        fits = may_link(share)
        return lambda i, j: fits(x, np.full(len(j), i), j)

    return prepare


def sets_linked(share: Fraction) -> Callable[[bytes, bytes], bool]:
    def same(raw_a: bytes, raw_b: bytes) -> bool:
        a, b = np.frombuffer(raw_a, np.uint64), np.frombuffer(raw_b, np.uint64)
        return bool(enough(len(np.intersect1d(a, b, assume_unique=True)), len(a), len(b), share))

    return same


def sets_of(ids: DataFrame, classes: DataFrame, documents: DataFrame, words: int) -> DataFrame:
    """(id, payload): the sorted hashes of the sets in ``ids``, made anew from one text of each class."""

    def arrays(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = Shingler(words)
        for batch in by_thousands(batches):
            sets = list(own.sets(batch.column("text")))
            yield pa.RecordBatch.from_arrays([pa.array([set_name(s) for s in sets], pa.int64()), pa.array([s.tobytes() for s in sets], pa.binary())], ["id", "payload"])

    wanted = cut(classes.join(ids, "id").select("h").distinct())
    texts = texts_of(documents).select("h", "text")
    return semi_join(texts, wanted, "h").dropDuplicates(["h"]).select("text").mapInArrow(frugal(arrays), "id bigint, payload binary").dropDuplicates(["id"])


def exact_links(pairs: DataFrame, classes: DataFrame, documents: DataFrame, words: int, share: Fraction) -> DataFrame:
    """The pairs (a, b) of classes whose sets reach ``share``: wide bitmaps first, then intersection."""

    def bounded(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            columns = (batch.column(c).to_pylist() for c in ("wide_a", "wide_b", "n_a", "n_b"))
            keep = [enough(overlap_bound(x, y, n, m), n, m, share) for x, y, n, m in zip(*columns, strict=True)]
            yield batch.select(["a", "b"]).filter(pa.array(keep, pa.bool_()))

    def intersect(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        same = sets_linked(share)
        for batch in batches:
            keep = [same(x, y) for x, y in zip(batch.column("x").to_pylist(), batch.column("y").to_pylist(), strict=True)]
            yield batch.select(["a", "b"]).filter(pa.array(keep, pa.bool_()))

    members = classes.select("id", "n", "wide")
    for s in ("a", "b"):
        pairs = pairs.join(members.selectExpr(f"id as {s}", f"n as n_{s}", f"wide as wide_{s}"), s)
    likely = cut(pairs.select("a", "b", "n_a", "n_b", "wide_a", "wide_b").mapInArrow(frugal(bounded), "a bigint, b bigint"))
    ends = likely.selectExpr("a as id").unionByName(likely.selectExpr("b as id")).distinct()
    sets = cut(sets_of(ends, classes, documents, words))
    both = likely.join(sets.selectExpr("id as a", "payload as x"), "a").join(sets.selectExpr("id as b", "payload as y"), "b")
    return both.select("a", "b", "x", "y").mapInArrow(frugal(intersect), "a bigint, b bigint")


def jaccard_components(documents: DataFrame, words: int = 5, share: Fraction = Fraction(4, 5)) -> DataFrame:
    """``doc_id, h, n_shingles, class_id, component_id, root`` for every row: the hash of its text, the size of its
    set, the least doc_id of an equal set, the least doc_id that links reach, and the name of the component (null
    for an empty set). Two sets link at ``share`` of their union."""
    made = class_rows(documents, words, share, shingle_order(documents, words))
    classes = stored(made.groupBy("id", "n").agg(F.min("doc_id").alias("class_id"), F.min("h").alias("h"), F.min("bits").alias("bits"), F.min("wide").alias("wide"), F.any_value("keys").alias("keys")))
    release(classes)
    groups = linked_groups(
        classes.select(F.explode("keys").alias("tile"), "id"),
        classes.select("id", "n", "bits"),
        may_link(share),
        lambda pairs: exact_links(pairs, classes, documents, words, share),
        lambda ids: sets_of(ids, classes, documents, words),
        near_sets(share),
        sets_linked(share),
    )
    named = classes.select("id", "n", "class_id")
    named = named.join(groups.selectExpr("node as id", "root"), "id", "left").withColumn("root", F.coalesce("root", "id"))
    named = named.join(named.groupBy("root").agg(F.min("class_id").alias("component_id")), "root")
    # the rows of a set of very many copies are dealt by its name and split by Spark
    joined = sizes_and_names(documents, words).join(named, ["id", "n"], "left")
    own = {c: F.when(F.col("n") > 0, F.col(c)).otherwise(F.col("doc_id")).alias(c) for c in ("class_id", "component_id")}
    return joined.select("doc_id", "h", F.col("n").alias("n_shingles"), own["class_id"], own["component_id"], "root")


def keep_one(documents: DataFrame, words: int = 5, share: Fraction = Fraction(4, 5)) -> DataFrame:
    """``documents`` with one row of each component: the least by (doc_id, hash of the text), a null doc_id first.
    Rows equal in both are copies, and one stays. Rows without a word all stay."""
    names = {c: fresh_name(documents, c) for c in ("doc", "hash")}
    rows = cut(jaccard_components(documents, words, share).where("root is not null").select("doc_id", "h", "root"))
    first = rows.groupBy("root").agg(F.min(F.struct("doc_id", "h")).alias("keep"), F.count(F.lit(1)).alias("n")).where("n > 1")
    met = cut(rows.join(first, "root").select("doc_id", "h", "keep"))
    kept = F.col("doc_id").eqNullSafe(F.col("keep.doc_id")) & (F.col("h") == F.col("keep.h"))
    gone = met.where(~kept).select("doc_id", "h").distinct()
    copied = cut(met.where(kept).groupBy("doc_id", "h").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("doc_id", "h"))
    keyed = documents.withColumn(names["hash"], row_hash("text"))

    def same_row(keys: DataFrame) -> tuple[DataFrame, F.Column]:
        keys = keys.select(F.col("doc_id").alias(names["doc"]), "h")
        return keys, F.col("doc_id").eqNullSafe(keys[names["doc"]]) & (F.col(names["hash"]) == keys["h"])

    left = keyed.join(*same_row(gone), "left_anti")
    if not copied.isEmpty():
        once = left.join(*same_row(copied), "left_semi").dropDuplicates(["doc_id", names["hash"]])
        left = left.join(*same_row(copied), "left_anti").unionByName(once)
    return left.drop(names["hash"])
