"""Counting in workers: patterns of rows, and rules whose left side a row holds, within runs of rows before any shuffle."""
from __future__ import annotations

import itertools
import math
import sys

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import cloudpickle
from pyspark.sql import DataFrame

# Travel by value, so executors need no copy of this package.
cloudpickle.register_pickle_by_value(sys.modules[__name__])

#: Rows that a worker counts together; keys that it holds for them at once.
RUN_ROWS, RUN_KEYS = 50_000, 1 << 20


def runs(batches):
    """Batches put together to tables of about ``RUN_ROWS`` rows."""
    held, n = [], 0
    for b in batches:
        held.append(b)
        n += b.num_rows
        if n >= RUN_ROWS:
            yield pa.Table.from_batches(held).combine_chunks()
            held, n = [], 0
    if n:
        yield pa.Table.from_batches(held).combine_chunks()


def whole(column) -> pa.Array:
    return column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column


def members(lists, wanted=None):
    """Of a column of lists (row, code, values): a code for each member, those that are null or not ``wanted`` left out."""
    lists = whole(lists)
    sizes = pc.fill_null(pc.list_value_length(lists), 0).to_numpy(zero_copy_only=False)
    coded = whole(pc.list_flatten(lists)).dictionary_encode()
    code = pc.fill_null(coded.indices, -1).to_numpy(zero_copy_only=False).astype(np.int64)
    row = np.repeat(np.arange(len(sizes)), sizes)
    keep = code >= 0
    if wanted is not None:
        ok = pc.is_in(coded.dictionary, value_set=pa.array(wanted, coded.dictionary.type)).to_numpy(zero_copy_only=False)
        keep &= np.append(ok, False)[code]
    return row[keep], code[keep], coded.dictionary


def counted(columns: list[np.ndarray], sizes: list[int]):
    """Distinct rows of columns of codes, each below its size, and how often each stands."""
    room = math.prod(sizes)
    if room >= 1 << 62:
        rows, n = np.unique(np.stack(columns, 1), axis=0, return_counts=True)
        return list(rows.T), n
    key = columns[0]
    for c, s in zip(columns[1:], sizes[1:]):
        key = key * s + c
    if room <= 4 * len(key):
        n = np.bincount(key)
        key = np.flatnonzero(n)
        n = n[key]
    else:
        key, n = np.unique(key, return_counts=True)
    out = []
    for s in reversed(sizes[1:]):
        key, c = np.divmod(key, s)
        out.append(c)
    return [key, *reversed(out)], n


def tally(rows: DataFrame, by: list[str], k: int, wanted: list[str] | None = None) -> DataFrame:
    """(*by, pattern, n): every ``k`` members of ``rest``, in its order, with the number of times within a run of rows.

    ``by``: string columns; ``wanted``: the members that count (all, if None). A pattern has a row for each run.
    """
    names = [*by, "pattern", "n"]

    def run(batches):
        for t in runs(batches):
            row, code, values = members(t.column("rest"), wanted)
            groups = [whole(t.column(c)).dictionary_encode(null_encoding="encode") for c in by]
            of = [g.indices.to_numpy(zero_copy_only=False).astype(np.int64) for g in groups]
            room = [*(max(len(g.dictionary), 1) for g in groups), *[max(len(values), 1)] * k]
            size = np.bincount(row, minlength=t.num_rows)
            start = np.cumsum(size) - size
            for length in np.unique(size[size >= k]).tolist():
                at = np.flatnonzero(size == length)
                places = itertools.combinations(range(length), k)
                while chosen := list(itertools.islice(places, 1 << 16)):
                    chosen = np.array(chosen)
                    step = max(RUN_KEYS // len(chosen), 1)
                    for lo in range(0, len(at), step):
                        part = at[lo : lo + step]
                        picked = code[start[part][:, None, None] + chosen[None]].reshape(-1, k)
                        cols, n = counted([*(np.repeat(o[part], len(chosen)) for o in of), *picked.T], room)
                        pattern = pa.ListArray.from_arrays(pa.array(np.arange(len(n) + 1) * k, pa.int32()), values.take(pa.array(np.stack(cols[len(by) :], 1).ravel())))
                        yield pa.RecordBatch.from_arrays([*(g.dictionary.take(pa.array(c)) for g, c in zip(groups, cols)), pattern, pa.array(n, pa.int64())], names)

    return rows.select(*by, "rest").mapInArrow(run, "".join(f"{c} string, " for c in by) + "pattern array<string>, n long")


def lookup(tuples: DataFrame, index: list) -> DataFrame:
    """(tid, rule_id, ann) of tuples (tid, items) that hold a whole left side. ``index``: (rule_id, ann, lhs_len, item)."""
    names = ["tid", "rule_id", "ann"]
    place: dict[tuple, int] = {}
    for r in index:
        place.setdefault((r["rule_id"], r["ann"], r["lhs_len"]), len(place))
    ids, anns, need = ([p[i] for p in place] for i in range(3))
    items = sorted({r["item"] for r in index})
    at = {x: i for i, x in enumerate(items)}
    entry = sorted((at[r["item"]], place[r["rule_id"], r["ann"], r["lhs_len"]]) for r in index)
    rule = np.array([e[1] for e in entry], np.int64)
    first = np.searchsorted(np.array([e[0] for e in entry], np.int64), np.arange(len(items) + 1))

    def run(batches):
        least, r_ids, r_anns = np.array(need, np.int64), pa.array(ids, pa.string()), pa.array(anns, pa.string())
        for t in runs(batches):
            row, code, values = members(t.column("items"), items)
            if not len(row):
                continue
            known = pc.fill_null(pc.index_in(values, value_set=pa.array(items, values.type)), -1).to_numpy(zero_copy_only=False).astype(np.int64)
            x = known[code]
            hits = first[x + 1] - first[x]
            upto = np.cumsum(hits)
            tid, lo = whole(t.column("tid")), 0
            ends = np.append(np.flatnonzero(row[1:] != row[:-1]) + 1, len(row))
            while lo < len(row):
                # Whole rows, as many as bring RUN_KEYS hits, one at least.
                fit = int(np.searchsorted(upto[ends - 1], RUN_KEYS + (upto[lo - 1] if lo else 0), side="right"))
                hi = int(ends[max(fit - 1, int(np.searchsorted(ends, lo, side="right")))])
                m = hits[lo:hi]
                found = rule[np.repeat(first[x[lo:hi]] - (np.cumsum(m) - m), m) + np.arange(m.sum())]
                (r, f), n = counted([np.repeat(row[lo:hi], m), found], [t.num_rows, len(ids)])
                full = n == least[f]
                r, f, lo = pa.array(r[full]), pa.array(f[full]), hi
                yield pa.RecordBatch.from_arrays([tid.take(r), r_ids.take(f), r_anns.take(f)], names)

    return tuples.select("tid", "items").mapInArrow(run, f"tid {tuples.schema['tid'].dataType.simpleString()}, rule_id string, ann string")
