"""Order-preserving packing of token streams by dynamic programming.

Documents follow each other in the order of their input split. A window may end after a document (free), after
a sentence (``sentence_cost`` tokens), or anywhere else (``split_cost``), the last only inside sentences longer
than a window and in the last window's worth of a segment. The cost of a window is its padding up to ``window``,
nothing if its length is a power of two, and the cost of its end. For one end the padding falls with the start,
so the best start is the least (cost so far + position) among the last ``window`` tokens: a monotone queue
yields it in constant time for each end.

A segment is about ``segment_tokens`` tokens of one input split, so memory is bounded and a lost task repeats
its split only, with the same sequence numbers. Nothing is shuffled.

Edge cases: a null or empty text is its closing id alone; repeated rows are packed as often as they come; an
empty table gives no rows; a text of any length is cut into several windows; other columns are not read.
"""

from __future__ import annotations

from collections import deque
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame

from edge_credit.llm.codec import REMEMBER, codec
from edge_credit.llm.support import frugal

SENTENCE_ENDS = (".", "!", "?", "\n", "。", "！", "？")


def best_cuts(places: np.ndarray, costs: np.ndarray, window: int) -> list[int]:
    """Places at which windows end, the last included. ``places`` rise from 0 by ``window`` at most each;
    ``costs`` is what ending a window there costs."""
    powers = [1 << k for k in range(window.bit_length()) if 1 << k < window]
    index = np.full(int(places[-1]) + 1, -1, np.int32)
    index[places] = np.arange(len(places))
    found = [index[np.maximum(places - p, 0)] for p in powers]
    ends = [np.flatnonzero((places >= p) & (at >= 0)) for p, at in zip(powers, found, strict=True)]
    exact_end = np.concatenate([*ends, [0]]).astype(np.int64)
    exact_start = np.concatenate([*(at[j] for at, j in zip(found, ends, strict=True)), [0]]).astype(np.int64)
    order = np.argsort(exact_end[:-1], kind="stable")
    exact_end, exact_start, met = [*exact_end[order].tolist(), -1], exact_start[order].tolist(), 0
    place, cost = places.tolist(), costs.tolist()
    total, came = [0] * len(place), [0] * len(place)
    queue: deque[tuple[int, int]] = deque([(0, 0)])  # (cost so far + position, index), rising in both
    for j in range(1, len(place)):
        end = place[j]
        while place[queue[0][1]] < end - window:
            queue.popleft()
        best, start = queue[0][0] + window - end, queue[0][1]
        while exact_end[met] == j:
            i = exact_start[met]
            met += 1
            if total[i] < best:
                best, start = total[i], i
        best += cost[j]
        total[j], came[j] = best, start
        key = best + end
        while queue and queue[-1][0] >= key:
            queue.pop()
        queue.append((key, j))
    cuts, j = [], len(place) - 1
    while j > 0:
        cuts.append(place[j])
        j = came[j]
    return cuts[::-1]


def candidate_places(ids: np.ndarray, document_ends: np.ndarray, ends_sentence: np.ndarray, window: int, sentence_cost: int, split_cost: int) -> tuple[np.ndarray, np.ndarray]:
    """Where windows of a segment may end, and what each place costs."""
    total = len(ids)
    tail = np.arange(max(1, total - window), total + 1)
    after = np.flatnonzero(ends_sentence[ids]) + 1
    known = np.unique(np.concatenate([[0], after, document_ends]))
    gaps = np.diff(known)
    wide = np.flatnonzero(gaps > window)
    inner = [np.arange(known[i] + window, known[i + 1], window) for i in wide.tolist()]
    places = np.unique(np.concatenate([known, tail, *inner]))
    costs = np.full(len(places), split_cost, np.int64)
    costs[np.isin(places, after, assume_unique=True)] = sentence_cost
    costs[np.isin(places, document_ends, assume_unique=True)] = 0
    return places, costs


def pack_documents(
    documents: DataFrame, vocabulary: str, window: int = 2048, end_id: int = 1, sentence_cost: int = 8, split_cost: int = 64, segment_tokens: int = 1 << 20, rows_at_once: int = 256, remember: int = REMEMBER
) -> DataFrame:
    """One row for each piece: ``doc_id, start, length, doc_tokens, sequence_id, offset, ids`` (ids as binary,
    little-endian unsigned 32-bit). Every id of every document, its closing ``end_id`` included, is in one piece.
    ``remember`` bounds the codec's memory; it changes no id."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = codec(vocabulary, forced=False, remember=remember)
        ends_sentence = np.array([t.decode("utf-8", "ignore").endswith(SENTENCE_ENDS) for t in own.token_bytes])
        closing = np.array([end_id], "<u4").tobytes()
        task = TaskContext.get()
        sequence = (task.partitionId() if task else 0) << 32

        def emit(keys: list, streams: list[bytes]) -> pa.RecordBatch:
            nonlocal sequence
            data = b"".join(streams)
            ids = np.frombuffer(data, "<u4")
            lengths = np.array([len(s) // 4 for s in streams], np.int64)
            ends = np.cumsum(lengths)
            begins = ends - lengths
            places, costs = candidate_places(ids, ends, ends_sentence, window, sentence_cost, split_cost)
            cuts = np.array(best_cuts(places, costs, window), np.int64)
            bounds = np.unique(np.concatenate([begins, [0], cuts, ends]))
            piece = bounds[:-1]
            document = np.searchsorted(ends, piece, side="right")
            windows = np.searchsorted(cuts, piece, side="right")
            opened = np.concatenate([[0], cuts])[windows]
            blobs = pa.Array.from_buffers(pa.binary(), len(piece), [None, pa.py_buffer((bounds * 4).astype(np.int32).tobytes()), pa.py_buffer(data)])
            columns = [pa.array([keys[i] for i in document.tolist()], pa.int64()), *map(pa.array, (piece - begins[document], np.diff(bounds), lengths[document], windows + sequence, piece - opened)), blobs]
            sequence += len(cuts)
            return pa.RecordBatch.from_arrays(columns, ["doc_id", "start", "length", "doc_tokens", "sequence_id", "offset", "ids"])

        keys, streams, held = [], [], 0
        for batch in batches:
            for at in range(0, batch.num_rows, rows_at_once):
                part = batch.slice(at, rows_at_once)
                for key, text in zip(part.column(0).to_pylist(), part.column(1).to_pylist(), strict=True):
                    stream = own.encode(text) + closing
                    keys.append(key)
                    streams.append(stream)
                    held += len(stream) // 4
                    if held >= segment_tokens:
                        yield emit(keys, streams)
                        keys, streams, held = [], [], 0
        if keys:
            yield emit(keys, streams)

    shape = "doc_id bigint, start bigint, length bigint, doc_tokens bigint, sequence_id bigint, offset bigint, ids binary"
    return documents.selectExpr("cast(doc_id as bigint) as doc_id", "cast(text as string) as text").mapInArrow(frugal(work), shape)
