"""Removal of long repeated byte strings with a family of sorted suffix indexes.

Every byte covered by a ``length``-byte string that also starts earlier (smaller doc_id, or
same document and earlier start) is removed, judged on the input.

A dense suffix array of the corpus costs several times the input, so the index is sparse:
in each window of ``length`` bytes one suffix is kept, the one whose first ``gram`` bytes hash
least.  Equal windows keep the same suffix, so no match is lost.  A kept suffix stands for
the run of windows that chose it; its entry holds the hash of its first bytes and of the
run's whole text, and entries are sorted by these instead of alphabetically (an even key).

Inside a task the index is a logarithmic family: each chunk of documents gives a sorted
batch, which is merge-scanned against the existing levels (the later of two equal entries is
reported, the earlier stays), becomes a level, and levels of like size merge.  So a passage
in a third of all documents leaves one entry a task.  The families of all tasks meet in one
shuffle, sorted by suffix; a streaming pass with one row of state finds later copies, and
suffixes whose runs differ ("open" ones: the edges of shared passages).  Only open runs are
compared window by window, by the same family and shuffle.

Defined cases: null texts are empty; documents without a doc_id come last; those that share a
doc_id (or have none) and differ in text are documents of their own, in the order of a hash of
the text; rows equal in doc_id and text are one document and each gets its result (:mod:`rows`).
An empty table gives no rows, extra columns are not carried, very long texts are indexed in
pieces that overlap by ``length - 1`` bytes.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from edgemine.llm.rows import identified
from edgemine.llm.words import CHUNK, U, bytes_of, chunks, mix, powers, prefix
from edgemine.session import settle, written

GRAM = 40
#: A piece of a very long document, and the bits that hold a position in it.
SEGMENT, MASK = 1 << 22, U((1 << 23) - 1)
#: A run of windows is one number: first start * SPAN + number of windows.
SPAN = 1 << 24


class LevelFamily:
    """Sorted levels of ``fingerprint -> (doc, pos, payload)``; each fingerprint keeps its earliest place."""

    def __init__(self) -> None:
        self.levels: list[list[np.ndarray]] = []

    def add(self, columns: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
        """Scan a batch ``[fingerprint, doc, pos, *payload]``; returns doc and pos of the later copies."""
        order = np.lexsort((columns[2], columns[1], columns[0]))
        columns = [c[order] for c in columns]
        mark, doc, pos = columns[:3]
        new = np.ones(len(mark), bool)
        new[1:] = mark[1:] != mark[:-1]
        head = np.flatnonzero(new)[np.cumsum(new) - 1] if len(mark) else np.empty(0, np.int64)
        late = ~new & ((doc != doc[head]) | (pos != pos[head]))
        found = [(doc[late], pos[late])]
        columns = [c[new] for c in columns]
        for level in self.levels:
            at = np.searchsorted(level[0], columns[0])
            at[at == len(level[0])] = 0
            hit = level[0][at] == columns[0]
            if not hit.any():
                continue
            mine, theirs = [c[hit] for c in columns], at[hit]
            d, p = level[1][theirs], level[2][theirs]
            earlier = (mine[1] < d) | ((mine[1] == d) & (mine[2] < p))
            same = (mine[1] == d) & (mine[2] == p)
            found.append((np.where(earlier, d, mine[1])[~same], np.where(earlier, p, mine[2])[~same]))
            for column, value in zip(level, mine, strict=True):
                column[theirs[earlier]] = value[earlier]
            columns = [c[~hit] for c in columns]
        if len(columns[0]):
            self.levels.append(columns)
        while len(self.levels) > 1 and 2 * len(self.levels[-1][0]) >= len(self.levels[-2][0]):
            b, a = self.levels.pop(), self.levels.pop()
            both = [np.concatenate(x) for x in zip(a, b, strict=True)]
            order = np.argsort(both[0], kind="stable")
            self.levels.append([c[order] for c in both])
        return np.concatenate([x for x, _ in found]), np.concatenate([x for _, x in found])

    def entries(self):
        return self.levels


def _segments(offs: np.ndarray, length: int):
    """(row, begin, end) of texts, very long ones as pieces that share ``length - 1`` bytes."""
    for row, (a, b) in enumerate(zip(offs[:-1], offs[1:], strict=True)):
        while b - a > SEGMENT:
            yield row, a, a + SEGMENT
            a += SEGMENT - length + 1
        if b - a >= length:
            yield row, a, b


def suffix_runs(data: np.ndarray, offs: np.ndarray, length: int, gram: int = GRAM):
    """Kept suffixes of some texts: row, first window's start in the text, number of windows, suffix hash, run hash."""
    todo = list(_segments(offs, length))
    at = 0
    while at < len(todo):
        upto = at + 1
        while upto < len(todo) and todo[upto][2] - todo[at][1] <= CHUNK:
            upto += 1
        rows, begin, end = (np.array(x) for x in zip(*todo[at:upto], strict=True))
        at, base = upto, begin[0]
        part = data[base : end[-1]]
        n = len(part)
        sums, (_, inv) = prefix(part), powers(n + 1)
        keys = mix((sums[gram:] - sums[:-gram]) * inv[: n - gram + 1])
        best = (keys & ~MASK) | np.arange(len(keys), dtype=np.uint64)
        width, want = 1, length - gram + 1
        while width < want:
            step = min(width, want - width)
            best = np.minimum(best[:-step], best[step:])
            width += step
        place = (best & MASK).astype(np.int64)
        valid = np.zeros(n - length + 2, np.int32)
        np.add.at(valid, begin - base, 1)
        np.add.at(valid, end - base - length + 1, -1)
        valid = np.cumsum(valid[:-1]) > 0
        step_in = np.ones(len(place), bool)
        step_in[1:] = (place[1:] != place[:-1]) | ~valid[:-1]
        step_in[begin - base] = True
        first = np.flatnonzero(valid & step_in)
        step_out = np.ones(len(place), bool)
        step_out[:-1] = step_in[1:] | ~valid[1:]
        last = np.flatnonzero(valid & step_out)
        which = np.searchsorted(begin - base, first, "right") - 1
        run = (sums[last + length] - sums[first]) * inv[first]
        run = mix(run + (last - first).astype(np.uint64) * U(0xD6E8FEB86659FD93) + (place[first] - first).astype(np.uint64) * U(0xCA5A826395121157))
        row = rows[which]
        yield row, first + base - offs[row], last - first + 1, keys[place[first]], run


def _out(key, ctx, doc, pos):
    return pa.RecordBatch.from_arrays([pa.array(key.view(np.int64)), pa.array(ctx.view(np.int64)), pa.array(doc), pa.array(pos)], names=["key", "ctx", "doc", "pos"])


def _late(doc: np.ndarray, pos: np.ndarray):
    """Runs that need no more comparing, joined where they touch and spread evenly; their pos is even, that of open entries odd."""
    if len(doc):
        order = np.lexsort((pos, doc))
        doc, pos = doc[order], pos[order]
        other = np.concatenate([[False], doc[1:] != doc[:-1]])
        shift = np.cumsum(other) << 40
        begin, end = pos // SPAN + shift, np.maximum.accumulate(pos // SPAN + pos % SPAN + shift)
        new = np.concatenate([[True], (begin[1:] > end[:-1]) | other[1:]])
        last = np.append(np.flatnonzero(new)[1:] - 1, len(pos) - 1)
        doc, pos = doc[new], (begin[new] - shift[new]) * SPAN + end[last] - begin[new]
    return _out(mix(doc.view(np.uint64) * U(31) + pos.view(np.uint64)), np.zeros(len(doc), np.uint64), doc, pos * 2)


def _index(length: int, gram: int):
    def run(batches):
        family = LevelFamily()
        for batch in batches:
            ids = batch.column(0).to_numpy(zero_copy_only=False)
            data, offs = bytes_of(batch.column(1))
            for i, j in chunks(offs):
                for row, start, span, suffix, whole in suffix_runs(data[offs[i] : offs[j]], offs[i : j + 1] - offs[i], length, gram):
                    doc, pos = ids[i + row], start * SPAN + span
                    yield _late(*family.add([mix(suffix * U(3) + whole), doc, pos, suffix, whole]))
        for _, doc, pos, suffix, whole in family.entries():
            for a in range(0, len(doc), 100_000):
                b = a + 100_000
                yield _out(suffix[a:b], whole[a:b], doc[a:b], pos[a:b] * 2 + 1)

    return run


def _columns(batch) -> list[np.ndarray]:
    return [c.to_numpy(zero_copy_only=False) for c in batch.columns]


def _ranges(doc, pos, kind) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(doc), pa.array(pos), pa.array(kind.astype(np.int32))], names=["doc", "pos", "open"])


def _meet(batches):
    """Later copies (open 0) and runs that must be compared by window (open 1), from entries sorted by (key, ctx, doc, pos)."""
    last = None  # key, ctx, doc, pos of the first entry of the current run
    held = False  # whether that entry is the only run of its key so far and not yet reported
    for batch in batches:
        key, ctx, doc, pos = _columns(batch)
        done = pos % 2 == 0
        if done.any():
            yield _ranges(doc[done], pos[done] // 2, np.zeros(int(done.sum())))
            key, ctx, doc, pos = (x[~done] for x in (key, ctx, doc, pos))
        if not len(key):
            continue
        pos = pos // 2
        if last is not None:
            key, ctx, doc, pos = (np.concatenate([[y], x]) for x, y in zip((key, ctx, doc, pos), last, strict=True))
        new = np.ones(len(key), bool)
        new[1:] = (key[1:] != key[:-1]) | (ctx[1:] != ctx[:-1])
        head = np.flatnonzero(new)
        of = head[np.cumsum(new) - 1]
        late = (doc != doc[of]) | (pos != pos[of])
        k = key[head]
        twin = np.zeros(len(head), bool)
        twin[1:] |= k[1:] == k[:-1]
        twin[:-1] |= k[1:] == k[:-1]
        if last is not None and not held:  # reported before
            twin[0] = False
        sent = head[twin]
        yield _ranges(np.concatenate([doc[late], doc[sent]]), np.concatenate([pos[late], pos[sent]]), np.concatenate([np.zeros(int(late.sum())), np.ones(len(sent))]))
        end = head[-1]
        held = not twin[-1] and (held or last is None or len(head) > 1)
        last = (key[end], ctx[end], doc[end], pos[end])


def _windows(length: int):
    """One entry for each window of the open runs, less the later copies that the task's own family finds."""

    def run(batches):
        family = LevelFamily()
        for batch in batches:
            ids = batch.column(0).to_numpy(zero_copy_only=False)
            data, offs = bytes_of(batch.column(1))
            for row, runs in enumerate(batch.column(2)):
                pos = np.unique(runs.values.to_numpy(zero_copy_only=False))
                start, span = pos // SPAN, pos % SPAN
                total = int(span.sum())
                at = np.repeat(start - np.concatenate([[0], np.cumsum(span)[:-1]]), span) + np.arange(total)
                text = data[offs[row] : offs[row + 1]]
                sums, (_, inv) = prefix(text), powers(len(text) + 1)
                mark = mix((sums[at + length] - sums[at]) * inv[at])
                yield _late(*family.add([mark, np.full(total, ids[row]), at * SPAN + 1]))
        for mark, doc, pos in family.entries():
            for a in range(0, len(doc), 100_000):
                b = a + 100_000
                yield _out(mark[a:b], np.zeros(len(mark[a:b]), np.uint64), doc[a:b], pos[a:b] * 2 + 1)

    return run


def _joined(runs: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray]:
    """Begin and end of maximal removed runs."""
    pos = np.unique(runs)
    begin, end = pos // SPAN, pos // SPAN + pos % SPAN - 1 + length
    end = np.maximum.accumulate(end)
    new = np.ones(len(pos), bool)
    new[1:] = begin[1:] > end[:-1]
    return begin[new], end[np.append(np.flatnonzero(new)[1:] - 1, len(pos) - 1)]


ENTRIES, RANGES = "key bigint, ctx bigint, doc bigint, pos bigint", "doc bigint, pos bigint, open int"


def _sorted_by_key(entries: DataFrame) -> DataFrame:
    return entries.repartition("key").sortWithinPartitions("key", "ctx", "doc", "pos")


def repeated_ranges(docs: DataFrame, length: int = 100, gram: int = GRAM) -> DataFrame:
    """``(doc, pos)``: window runs to remove, ``pos`` = first start * SPAN + number of windows.

    ``docs`` is ``(doc, text)`` with an ordering key without nulls.
    """
    if not 0 < length - gram < 127:
        raise ValueError("length - gram must lie between 1 and 126")
    entries = docs.select("doc", "text").mapInArrow(_index(length, gram), ENTRIES)
    met = written(_sorted_by_key(entries).mapInArrow(_meet, RANGES), "met")
    settle(docs.sparkSession)
    runs = met.where("open = 1").groupBy("doc").agg(F.collect_list("pos").alias("runs"))
    windows = docs.join(runs, "doc").select("doc", "text", "runs").mapInArrow(_windows(length), ENTRIES)
    late = written(_sorted_by_key(windows).mapInArrow(_meet, RANGES).where("open = 0"), "late-windows")
    settle(docs.sparkSession)
    return met.where("open = 0").unionByName(late).select("doc", "pos")


def without_repeats(docs: DataFrame, length: int = 100, gram: int = GRAM, digest: bool = False) -> DataFrame:
    """``docs(doc_id, text)`` with what is left of each text.

    Returns doc_id, n_bytes, n_removed, n_spans, removed (array of byte ranges) and kept (binary);
    with ``digest`` only kept_sha256 stands for the last two.
    """
    keyed, names = identified(docs.select(F.col("doc_id").cast("bigint"), F.col("text").cast("string").alias("text")), "doc")
    alone = keyed if names is None else keyed.dropDuplicates(["doc"])
    found = repeated_ranges(alone.select("doc", "text"), length, gram).groupBy("doc").agg(F.collect_list("pos").alias("runs"))
    tail = "kept_sha256 string" if digest else "removed array<struct<begin: bigint, end: bigint>>, kept binary"
    kind = pa.list_(pa.struct([("begin", pa.int64()), ("end", pa.int64())]))

    def cut(batches):
        for batch in batches:
            data, offs = bytes_of(batch.column(1))
            sizes, removed, spans, last, where = [], [], [], [], []
            for row, runs in enumerate(batch.column(2)):
                text = data[offs[row] : offs[row + 1]]
                begin, end = _joined(runs.values.to_numpy(zero_copy_only=False), length) if runs.is_valid else (np.empty(0, np.int64),) * 2
                edges = np.concatenate([[0], np.stack([begin, end], 1).ravel(), [len(text)]])
                kept = b"".join(text[a:b].tobytes() for a, b in edges.reshape(-1, 2))
                sizes.append(len(text))
                removed.append(int((end - begin).sum()))
                spans.append(len(begin))
                last.append(hashlib.sha256(kept).hexdigest() if digest else kept)
                where.append([{"begin": int(a), "end": int(b)} for a, b in zip(begin, end, strict=True)] if not digest else None)
            arrays = [batch.column(0), pa.array(sizes, pa.int64()), pa.array(removed, pa.int64()), pa.array(spans, pa.int64())]
            arrays += [pa.array(last, pa.string())] if digest else [pa.array(where, kind), pa.array(last, pa.binary())]
            yield pa.RecordBatch.from_arrays(arrays, names=["doc_id", "n_bytes", "n_removed", "n_spans", *(["kept_sha256"] if digest else ["removed", "kept"])])

    whole = keyed.join(found, "doc", "left").select(F.col("doc_id").cast("bigint"), "text", "runs")
    return whole.mapInArrow(cut, f"doc_id bigint, n_bytes bigint, n_removed bigint, n_spans bigint, {tail}")
