"""Depth-first searches inside a task, over groups of vertices that come sorted and clustered.

A group (grp) is a set of vertices that its searches can't leave: rows (grp, vertex, first, near), ``first`` where a
search starts, ``near`` the vertex's neighbours in ascending order.  A small group is searched in dictionaries.  Of one
with more neighbours only arrays over its vertices stay in memory; the neighbours lie in a temporary file of the task.
"""

from __future__ import annotations

import mmap
import tempfile
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

#: Neighbours up to which a group is searched in dictionaries, and rows of a batch of results.
SMALL, ROWS = 1_000_000, 1 << 16
#: Neighbours looked at in one step.
STEP = 64
OUT = pa.schema([("start", pa.int64()), ("vertex", pa.int64()), ("ord", pa.int32())])


def _rows(starts, vertices, orders) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(starts, pa.int64()), pa.array(vertices, pa.int64()), pa.array(orders, pa.int32())], schema=OUT)


def _small(batches: list[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Searches of all groups of some batches."""
    t = pa.Table.from_batches(batches)
    groups, vertices, first, near = (t.column(c).to_pylist() for c in ("grp", "vertex", "first", "near"))
    starts, found, orders = [], [], []
    i = 0
    while i < len(groups):
        j = i
        while j < len(groups) and groups[j] == groups[i]:
            j += 1
        lists = dict(zip(vertices[i:j], near[i:j], strict=True))
        for start in (v for v, is_first in zip(vertices[i:j], first[i:j], strict=True) if is_first):
            stack, seen, out = [start], set(), []
            while stack:
                x = stack.pop()
                if x not in seen:
                    seen.add(x)
                    out.append(x)
                    stack += [y for y in reversed(lists.get(x) or ()) if y not in seen]
            starts += [start] * len(out)
            found += out
            orders += range(len(out))
            if len(found) >= ROWS:
                yield _rows(starts, found, orders)
                starts, found, orders = [], [], []
        i = j
    if found:
        yield _rows(starts, found, orders)


class Spool:
    """One large group: vertices in arrays, neighbours in a file."""

    def __init__(self):
        self.file = tempfile.TemporaryFile()
        self.vertices, self.sizes, self.starts, self.more = [], [], [], np.empty(0, np.int64)

    def add(self, batch: pa.RecordBatch) -> None:
        near = batch.column("near")
        vertices = batch.column("vertex").to_numpy(zero_copy_only=False)
        self.vertices.append(vertices)
        self.sizes.append(pc.fill_null(pc.list_value_length(near), 0).to_numpy(zero_copy_only=False).astype(np.int64))
        self.starts.append(vertices[pc.fill_null(batch.column("first"), False).to_numpy(zero_copy_only=False)])
        values = near.flatten().to_numpy(zero_copy_only=False).astype("<i8", copy=False)
        self.more = np.union1d(self.more, values)
        self.file.write(values.tobytes())

    def search(self) -> Iterator[pa.RecordBatch]:
        self.file.flush()
        own, sizes = np.concatenate(self.vertices), np.concatenate(self.sizes)
        ids = np.union1d(own, self.more)
        self.vertices, self.sizes, self.more = [], [], ids[:0]
        ends = np.cumsum(sizes)
        begin, end = np.zeros(len(ids), np.int64), np.zeros(len(ids), np.int64)
        at = np.searchsorted(ids, own)
        begin[at], end[at] = ends - sizes, ends
        if ends[-1]:
            with mmap.mmap(self.file.fileno(), 0) as held:
                far = np.frombuffer(held, "<i8")
                for k in range(0, len(far), 1 << 20):
                    far[k : k + (1 << 20)] = np.searchsorted(ids, far[k : k + (1 << 20)])
                yield from self._all(ids, begin, end, far)
                del far
        else:
            yield from self._all(ids, begin, end, ids[:0])
        self.file.close()

    def _all(self, ids, begin, end, far) -> Iterator[pa.RecordBatch]:
        for start in np.concatenate(self.starts).tolist():
            order = _walk(int(np.searchsorted(ids, start)), begin.copy(), end, far)
            for k in range(0, len(order), ROWS):
                part = ids[order[k : k + ROWS]]
                yield _rows(np.full(len(part), start), part, np.arange(k, k + len(part)))


def _walk(start: int, at: np.ndarray, end: np.ndarray, far: np.ndarray) -> np.ndarray:
    """Places of vertices in depth-first order; ``at`` moves on over each vertex's neighbours, each of which is passed once."""
    seen = np.zeros(len(at), bool)
    seen[start] = True
    order, n = np.empty(len(at), np.int64), 1
    order[0] = start
    stack = [start]
    while stack:
        x = stack[-1]
        p, stop = int(at[x]), int(end[x])
        while p < stop:
            some = far[p : min(p + STEP, stop)]
            old = seen[some]
            k = int(old.argmin())
            if old[k]:
                p += len(some)
                continue
            y = int(some[k])
            at[x] = p + k + 1
            seen[y] = True
            order[n] = y
            n += 1
            stack.append(y)
            break
        else:
            stack.pop()
    return order[:n]


def search(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(start, vertex, ord) of every search of a partition sorted by group and vertex."""
    held: list[pa.RecordBatch] = []
    size, spool, last = 0, None, None
    for batch in (b for b in batches if b.num_rows):
        groups = batch.column("grp").to_numpy(zero_copy_only=False)
        if last is not None and groups[0] != last:
            # The group that was held ends with the batch before.
            yield from spool.search() if spool else _small(held)
            held, size, spool = [], 0, None
        last = groups[-1]
        cut = int(np.searchsorted(groups, last))
        if cut:
            # All groups but the batch's last one end here.
            if spool:
                other = int(np.searchsorted(groups, groups[0], side="right"))
                spool.add(batch.slice(0, other))
                yield from spool.search()
                batch, cut, spool = batch.slice(other), cut - other, None
            if cut:
                yield from _small([*held, batch.slice(0, cut)])
            held, size, batch = [], 0, batch.slice(cut)
        if spool:
            spool.add(batch)
            continue
        held.append(batch)
        size += len(batch.column("near").flatten()) + batch.num_rows
        if size > SMALL:
            spool = Spool()
            for b in held:
                spool.add(b)
            held = []
    if spool:
        yield from spool.search()
    elif held:
        yield from _small(held)
