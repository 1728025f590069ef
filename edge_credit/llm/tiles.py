"""Connected groups of members that meet in tiles, without listing all pairs of a group.

A tile is a set of members that share a key; every pair whose similarity reaches the bound shares one. Only
connected groups are wanted, so a pair that other links connect already needs no look.

1. ``meetings`` deals (tile, id) rows out by tile and drops, as the sorted rows stream past in bounded memory, what is alone.
2. First look: in each box (a tile, or a part of a large one) a member that fits no leader before it becomes a
   leader; each other member is paired with the first leader it fits and joins its star. "Fits" is a bound from
   above on traits, so there is one pair a member at most. Members of different stars that fit are compared as
   arrays in the task; where these pairs are more than ``FEW`` a member, only a spanning forest of them leaves it.
   ``verify`` decides the pairs exactly. Large tiles are dealt into boxes once more, by another hash, so that parts
   of one group meet.
3. Second look: a member whose pair with its leader is no link has not met the rest of its star, so tiles with such
   members, and large ones, are compared once more in the same way, pairs of one group left out.
4. What the forests connect beyond the groups is a bundle. Its members move to one task, each once, with what an
   exact check needs, and a union-find there skips every pair that is connected already. Tiles and bundles above
   ``MOST`` members, and bundles of more than ``HEAVY`` bytes, are compared in pairs of parts.

So rows that move are members, never pairs of a group. A group of mutual near misses still costs the square of its
size in bit counts inside tasks, which is inherent in an exact join.

Edge cases: repeated (tile, id) rows make no pair; a tile of one member, an empty table and a tile whose members are
one group make no pair; ids are 64-bit numbers and null ids or tiles must not come in; ties don't matter, since
groups don't depend on the order of members.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from edge_credit.llm.components import components
from edge_credit.llm.support import cut, discard, few, frugal, release, spread, stored

MOST = 2048
FEW = 4
AT_ONCE = 8192  # pairs that are decided together
HEAVY, HEAVY_PARTS = 1 << 17, 16  # bytes of payloads of a part, and the parts that bytes alone make of a bundle
BESIDE = -1  # the side of a member that is compared with all others of its box

Traits = dict[str, np.ndarray]
Fits = Callable[[Traits, np.ndarray, np.ndarray], np.ndarray]


def alone_dropped(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows sorted by tile without tiles of one member; repeats of a row go where they lie in one batch. Only the last
    tile of a batch is held back, and that only while it may yet prove to have one member."""
    held = np.zeros((0, 2), np.int64)
    for batch in batches:
        rows = np.stack([batch.column(0).to_numpy(), batch.column(1).to_numpy()], axis=1)
        rows = np.concatenate([held, rows])
        if not len(rows):
            continue
        rows = rows[np.lexsort((rows[:, 1], rows[:, 0]))]
        fresh = np.ones(len(rows), bool)
        fresh[1:] = (rows[1:] != rows[:-1]).any(axis=1)
        rows = rows[fresh]
        same = rows[1:, 0] == rows[:-1, 0]
        keep = np.concatenate([[False], same]) | np.concatenate([same, [False]])
        held = rows[-2:] if keep[-1] else rows[-1:]  # of a tile that is known to be none of one member, two rows stay
        held = held.copy()
        out = rows[:-1][keep[:-1]] if not keep[-1] else rows[:-2][keep[:-2]]
        if len(out):
            yield pa.RecordBatch.from_arrays([pa.array(out[:, 0]), pa.array(out[:, 1])], ["tile", "id"])
    if len(held) == 2:
        yield pa.RecordBatch.from_arrays([pa.array(held[:, 0]), pa.array(held[:, 1])], ["tile", "id"])


def meetings(tiles: DataFrame) -> DataFrame:
    """``tiles`` (tile, id) without tiles of one member and without most repeats."""
    return spread(tiles.select("tile", "id"), "tile").sortWithinPartitions("tile").mapInArrow(frugal(alone_dropped), "tile bigint, id bigint")


def whole_boxes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Batches of rows sorted by their first column, cut where that column changes."""
    held: list[pa.RecordBatch] = []
    for batch in batches:
        if not batch.num_rows:
            continue
        box = batch.column(0).to_numpy()
        if held and held[0].column(0)[0].as_py() != box[0]:
            yield in_order(joined(held))
            held = []
        last = int(np.searchsorted(box, box[-1], "left"))
        if last:
            yield in_order(joined([*held, batch.slice(0, last)]))
            held = []
        held.append(batch.slice(last))
    if held:
        yield in_order(joined(held))


def in_order(batch: pa.RecordBatch) -> pa.RecordBatch:
    """The same rows by (box, id), so that leaders don't depend on the order in which rows arrived."""
    names = batch.schema.names
    return batch.take(pa.array(np.lexsort((batch.column(names.index("id")).to_numpy(), batch.column(0).to_numpy()))))


def joined(batches: list[pa.RecordBatch]) -> pa.RecordBatch:
    return batches[0] if len(batches) == 1 else pa.Table.from_batches(batches).combine_chunks().to_batches()[0]


def arrays_of(batch: pa.RecordBatch) -> Traits:
    """Columns as arrays; binary ones, of one width, as rows of 64-bit words."""
    out: Traits = {}
    for name in batch.schema.names:
        column = batch.column(name)
        if pa.types.is_binary(column.type):
            raw = b"".join(column.to_pylist())
            out[name] = np.frombuffer(raw, np.uint64).reshape(batch.num_rows, -1)
        else:
            out[name] = column.to_numpy(zero_copy_only=False)
    return out


def first_pairs(x: Traits, fits: Fits) -> tuple[np.ndarray, np.ndarray]:
    """Rows (leader, member): each member with the first leader of its box that it fits, all boxes at once."""
    box, own, rows, leaders, members = x["box"], x["id"], np.arange(len(x["box"])), [], []
    while len(rows):
        head = np.ones(len(rows), bool)
        head[1:] = box[rows[1:]] != box[rows[:-1]]
        lead = rows[head][np.cumsum(head) - 1][~head]
        rows = rows[~head]
        if not len(rows):
            break
        repeat = own[lead] == own[rows]
        lead, rows = lead[~repeat], rows[~repeat]
        ok = fits(x, lead, rows)
        leaders.append(lead[ok])
        members.append(rows[ok])
        rows = rows[~ok]
    none = np.zeros(0, np.int64)
    return np.concatenate([none, *leaders]), np.concatenate([none, *members])


def flat(parent: np.ndarray) -> np.ndarray:
    while True:
        up = parent[parent]
        if np.array_equal(up, parent):
            return up
        parent = up


def top(parent: np.ndarray, i: int) -> int:
    while parent[i] != i:
        parent[i] = parent[parent[i]]
        i = int(parent[i])
    return i


def unseen_pairs(x: Traits, fits: Fits, paired: tuple[np.ndarray, np.ndarray]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The pairs of a box that fit, lie in different groups and were not paired; where they are more than ``FEW`` a
    member, only a spanning forest of them. Returns rows, rows, and whether a pair is one of such a forest. Row i
    meets row i + k of its box, for all i at once."""
    box, own, grp, side, n = x["box"], x["id"], x["grp"], x["side"], len(x["box"])
    first = np.flatnonzero(np.concatenate([[True], box[1:] != box[:-1]]))
    number = np.cumsum(np.concatenate([[False], box[1:] != box[:-1]]))
    room = FEW * np.diff(np.append(first, n))
    dense, met = np.zeros(len(first), bool), np.zeros(len(first), np.int64)
    seen = np.sort(np.minimum(*paired) * n + np.maximum(*paired)) if len(paired[0]) else np.zeros(0, np.int64)
    label, parent = np.arange(n), np.arange(n)
    left, right = [], []
    forest: list[tuple[int, int]] = []
    i, k = np.arange(n), 0
    while True:
        k += 1
        i = i[i + k < n]
        i = i[box[i] == box[i + k]]
        if not len(i):
            break
        j = i + k
        open_ = (grp[i] != grp[j]) & (own[i] != own[j]) & (~dense[number[i]] | (label[i] != label[j])) & ((side[i] == BESIDE) | (side[i] != side[j]))
        a, b = i[open_], j[open_]
        if not len(a):
            continue
        ok = fits(x, a, b)
        a, b = a[ok], b[ok]
        if len(seen) and len(a):
            at = np.minimum(np.searchsorted(seen, a * n + b), len(seen) - 1)
            fresh = seen[at] != a * n + b
            a, b = a[fresh], b[fresh]
        if not len(a):
            continue
        thin = ~dense[number[a]]
        left.append(a[thin])
        right.append(b[thin])
        met += np.bincount(number[a], minlength=len(met))
        dense = met > room
        for p, q in zip(a.tolist(), b.tolist(), strict=True):
            r, s = top(parent, p), top(parent, q)
            if r != s:
                parent[max(r, s)] = min(r, s)
                forest.append((p, q))
        parent = flat(parent)
        label = parent.copy()
    none = np.zeros(0, np.int64)
    a, b = np.concatenate([none, *left]), np.concatenate([none, *right])
    thin = ~dense[number[a]]
    tree = np.array([e for e in forest if dense[number[e[0]]]], np.int64).reshape(-1, 2)
    return np.concatenate([a[thin], tree[:, 0]]), np.concatenate([b[thin], tree[:, 1]]), np.arange(int(thin.sum()) + len(tree)) >= int(thin.sum())


def parts_for(rows: DataFrame, key: str, turn: int | None, weight: str | None = None) -> DataFrame:
    """``rows`` with ``box`` and ``side``: one box a key, but keys of more than ``MOST`` rows in parts, and those whose
    ``weight`` (a number) is above ``HEAVY``. With a ``turn`` a part is a box (dealt by a hash of that turn); without
    one every pair of parts is."""
    size = F.ceil(F.col("n_rows") / F.lit(MOST // 2)).cast("long")
    large = F.col("n_rows") > MOST
    if weight:
        heavy = F.least(F.ceil(F.col("weight") / F.lit(HEAVY)).cast("long"), F.lit(HEAVY_PARTS).cast("long"), F.col("n_rows"))
        size, large = F.greatest(F.when(large, size).otherwise(F.lit(1).cast("long")), heavy), large | (F.col("weight") > HEAVY)
    total = F.sum(weight or F.lit(0)).alias("weight")
    many = cut(rows.groupBy(key).agg(F.count(F.lit(1)).alias("n_rows"), total).where(large).select(key, size.alias("n_parts")))
    beside = F.lit(BESIDE).cast("int").alias("side")
    rest = [F.col(c) for c in rows.columns if c not in (key, weight)]
    if many.isEmpty():
        return rows.select(F.col(key).alias("box"), beside, *rest)
    many = F.broadcast(many) if few(many) else many
    small = rows.join(many.select(key), key, "left_anti").select(F.xxhash64(key, F.lit(-1), F.lit(-1)).alias("box"), beside, *rest)
    count = F.col("n_parts")
    part = F.pmod(F.xxhash64("id", F.lit(turn or 0)), count)
    large = rows.join(many, key).withColumn("part", part)
    if turn is not None:
        large = large.select(F.xxhash64(key, F.col("part"), F.col("part")).alias("box"), beside, *rest)
    else:
        large = large.withColumn("other", F.explode(F.sequence(F.lit(0).cast("long"), count - 1)))
        side = F.when(F.col("part") == F.col("other"), BESIDE).when(F.col("part") < F.col("other"), 0).otherwise(1).cast("int").alias("side")
        large = large.select(F.xxhash64(F.col(key), F.least("part", "other"), F.greatest("part", "other")).alias("box"), side, *rest)
    return small.unionByName(large)


def sorted_boxes(rows: DataFrame, key: str, turn: int | None, weight: str | None = None) -> DataFrame:
    return spread(parts_for(rows, key, turn, weight), "box").sortWithinPartitions("box")


def pairs_of(x: Traits, a: np.ndarray, b: np.ndarray, wide: np.ndarray | None = None, tree: np.ndarray | None = None) -> pa.RecordBatch:
    first, second = x["id"][a], x["id"][b]
    both = [pa.array(np.minimum(first, second), pa.int64()), pa.array(np.maximum(first, second), pa.int64())]
    if wide is None:
        return pa.RecordBatch.from_arrays(both, ["a", "b"])
    return pa.RecordBatch.from_arrays([*both, pa.array(x["tile"][a]), pa.array(wide), pa.array(tree)], ["a", "b", "tile", "wide", "tree"])


def bundle_links(payloads: list, x: Traits, near: Callable[[list], Callable[[int, np.ndarray], np.ndarray]], same: Callable[[object, object], bool], many: Callable[[list, list], np.ndarray] | None = None) -> tuple[list[int], list[int]]:
    """Links (rows) of one box that connect what its groups leave apart, by exact checks: one by one, or ``AT_ONCE``
    at a time where ``many`` decides lists of payloads."""
    n, rough = len(payloads), near(payloads)
    first = {}
    parent = np.array([first.setdefault(g, i) for i, g in enumerate(x["grp"].tolist())])
    left, right, side = [], [], x["side"]
    asked: list[tuple[int, int]] = []

    def link(i: int, q: int) -> None:
        r, s = top(parent, i), top(parent, q)
        if r != s:
            parent[max(r, s)] = min(r, s)
            left.append(i)
            right.append(q)

    def settle() -> None:
        if asked:
            for at in np.flatnonzero(many([payloads[i] for i, _ in asked], [payloads[q] for _, q in asked])).tolist():
                link(*asked[at])
        asked.clear()

    for i in range(n - 1):
        label = flat(parent)
        j = np.arange(i + 1, n)
        j = j[(label[j] != label[i]) & ((side[j] == BESIDE) | (side[j] != side[i]))]
        if len(j):
            for q in j[rough(i, j)].tolist():
                if many is not None:
                    asked.append((i, q))
                elif top(parent, i) != top(parent, q) and same(payloads[i], payloads[q]):
                    link(i, q)
        if len(asked) >= AT_ONCE:
            settle()
    settle()
    return left, right


def linked_groups(
    tiles: DataFrame | list[DataFrame],
    traits: DataFrame,
    fits: Fits,
    verify: Callable[[DataFrame], DataFrame],
    payload: Callable[[DataFrame], DataFrame],
    near: Callable[[list], Callable[[int, np.ndarray], np.ndarray]],
    same: Callable[[object, object], bool],
    many: Callable[[list, list], np.ndarray] | None = None,
) -> DataFrame:
    """``node, root`` of all members with a link.

    ``tiles``: (tile, id), or a list of such tables that have no tile in common, which are dealt out one after the
    other so that the disk holds one at a time. ``traits``: one row an id, with columns ``fits`` reads (arrays and two arrays of rows; it
    may see ``tile`` too). ``verify`` keeps the pairs (a, b) that are links. ``payload`` gives (id, payload) for a
    table of ids; ``near`` prepares a rough bound on the payloads of a box; ``same`` decides two payloads, ``many``
    (if there is one) lists of them."""
    shared = None
    kept = []
    for some in tiles if isinstance(tiles, list) else [tiles]:
        kept.append(stored(meetings(some)))
        release(kept[-1])
        shared = kept[-1] if shared is None else shared.unionByName(kept[-1])
    large = cut(shared.groupBy("tile").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > MOST).select("tile"))
    hot = not large.isEmpty()
    large = F.broadcast(large) if few(large) else large
    rows = shared.join(traits, "id").withColumn("key", F.col("tile"))

    def look(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in whole_boxes(batches):
            x = arrays_of(batch)
            yield pairs_of(x, *first_pairs(x, fits))

    def look_across(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in whole_boxes(batches):
            x = arrays_of(batch)
            lead, member = first_pairs(x, fits)
            x["grp"] = np.arange(len(x["box"]))
            x["grp"][member] = lead
            star = np.bincount(x["grp"], minlength=len(x["grp"]))
            left, right, tree = unseen_pairs(x, fits, (lead, member))
            none = np.zeros(len(left), bool)
            yield pairs_of(x, np.concatenate([lead, left]), np.concatenate([member, right]), np.concatenate([star[lead] > 2, none]), np.concatenate([np.zeros(len(lead), bool), tree]))

    shape = "a bigint, b bigint, tile bigint, wide boolean, tree boolean"
    # pairs of a star (wide: of one of three or more) and between stars, and (tree) what stands for too many of these
    met = stored(sorted_boxes(rows, "key", 0).mapInArrow(frugal(look_across), shape))
    release(met)
    kept.append(met)
    links = cut(verify(cut(met.where("not tree").select("a", "b").distinct())).select("a", "b"))
    release(links)
    if hot:  # parts of a large tile meet by another hash
        pairs = sorted_boxes(shared.join(large, "tile").join(traits, "id").withColumn("key", F.col("tile")), "key", 1).mapInArrow(frugal(look), "a bigint, b bigint").distinct().join(met.select("a", "b"), ["a", "b"], "left_anti")
        links = links.unionByName(cut(verify(cut(pairs)).select("a", "b")))
        release(links)
    groups = cut(components(links))

    # members of a star whose pair with the leader is no link have not been compared with the rest of it
    failed = met.where("wide").join(links, ["a", "b"], "left_anti").select("tile")
    again = cut(failed.unionByName(large).distinct())
    again = F.broadcast(again) if few(again) else again
    roots = groups.selectExpr("node as id", "root as grp")
    rest = shared.join(again, "tile").join(roots, "id", "left").withColumn("grp", F.coalesce("grp", "id"))
    rest = rest.join(traits, "id").withColumn("key", F.col("tile"))

    def look_again(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in whole_boxes(batches):
            x = arrays_of(batch)
            paired = (np.zeros(0, np.int64),) * 2 if hot else first_pairs(x, fits)
            left, right, tree = unseen_pairs(x, fits, paired)
            yield pairs_of(x, left, right, np.zeros(len(left), bool), tree)

    unseen = stored(sorted_boxes(rest, "key", None).mapInArrow(frugal(look_again), shape))
    release(unseen)
    kept.append(unseen)
    pairs = cut(unseen.where("not tree").select("a", "b").distinct().join(met.select("a", "b"), ["a", "b"], "left_anti"))
    if not pairs.isEmpty():
        links = links.unionByName(cut(verify(pairs).select("a", "b")))
        groups = cut(components(links))
    release(groups)
    edges = unseen.unionByName(met).where("tree").select("a", "b").distinct()
    roots = groups.selectExpr("node as id", "root as grp")
    for s in ("a", "b"):
        edges = edges.join(roots.selectExpr(f"id as {s}", f"grp as grp_{s}"), s, "left")
    edges = cut(edges.where("coalesce(grp_a, a) != coalesce(grp_b, b)").select("a", "b"))
    release(edges)
    if edges.isEmpty():
        discard(*kept)
        return groups
    bundles = cut(components(edges))
    members = bundles.selectExpr("node as id", "root as key").join(groups.selectExpr("node as id", "root as grp"), "id", "left").withColumn("grp", F.coalesce("grp", "id"))
    kept.append(stored(members.join(payload(bundles.selectExpr("node as id")), "id")))
    filled = sorted_boxes(kept[-1].withColumn("bytes", F.length("payload")), "key", None, "bytes")

    def settle(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in whole_boxes(batches):
            box = batch.column("box").to_numpy()
            starts = np.flatnonzero(np.concatenate([[True], box[1:] != box[:-1]])).tolist()
            for start, end in zip(starts, [*starts[1:], len(box)], strict=True):
                part = batch.slice(start, end - start)
                x = arrays_of(part.drop_columns(["payload"]))
                left, right = bundle_links(part.column("payload").to_pylist(), x, near, same, many)
                yield pairs_of(x, np.array(left, np.int64), np.array(right, np.int64))

    more = cut(filled.mapInArrow(frugal(settle), "a bigint, b bigint").distinct())
    release(more)
    discard(*kept)
    return groups if more.isEmpty() else cut(components(links.unionByName(more)))
