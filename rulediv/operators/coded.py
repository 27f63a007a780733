"""Sums over groups of cells, for many keys at once: a task has all cells of its values of one attribute, gives every attribute codes of its own and counts the groups of each key by them.

So nothing is exchanged but the cells, once for each attribute that some keys are dealt by, and a number a key; rows are never repeated for keys."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Ask:
    """What is asked of a key: `keys` are places of columns, `head` one more or -1; t, s and exists as signatures have them."""

    sig: int
    keys: tuple[int, ...]
    head: int = -1
    t: int = 0
    s: int = 0
    exists: bool = False


def sums(dealt: DataFrame, columns: list[str], asks: list[Ask], distinct: bool = False, kind: str = "sums") -> DataFrame:
    """(sig, x, y, z), whole numbers as texts, a row for each task and key: pairs in x; with a head, violating pairs, tuples in a violation and tuples to delete. `dealt` has the columns, bits and n, and all rows of a group in one task.

    Of the kind `members`: (ids, sigs), with a row's ids the asks with a head in whose violations it is.
    """

    def grouped(code, size):
        """Codes without gaps where there are many, and how many there are."""
        if size <= 4 * len(code) + 1024:
            return code, size
        found = pa.array(code).dictionary_encode()  # by hashes, where np.unique sorts
        return found.indices.to_numpy(zero_copy_only=False).astype(np.int64), len(found.dictionary)

    def total(code, size, n):
        return np.bincount(code, n, size).astype(np.int64)

    def product(a, b, rows):
        """Exact at any size: sums of products of parts are at most the square of all rows."""
        return int(a @ b) if rows < 3 * 10**9 else sum(int(x) * int(y) for x, y in zip(a, b))

    def run(batches):
        read = list(batches)
        table = pa.Table.from_batches(read) if read else None
        out, hits = {c: [] for c in ("sig", "x", "y", "z")}, []
        if table is not None and table.num_rows:
            n, bits, codes, sizes = table.column("n").to_numpy().astype(np.float64), table.column("bits").to_numpy(), {}, {}
            for i, c in enumerate(columns):
                found = table.column(c).combine_chunks().dictionary_encode()
                found = found.combine_chunks() if isinstance(found, pa.ChunkedArray) else found
                codes[i], sizes[i] = found.indices.fill_null(-1).to_numpy(zero_copy_only=False).astype(np.int64), max(1, len(found.dictionary))
            rows = int(n.sum())
            if kind == "members":
                asked = pc.greater(pc.list_value_length(table.column("ids")), 0).to_numpy()
            # Keys in order, so that each goes on from what it shares with the last: the rows that have it, and their codes.
            stack, last = [(np.arange(len(n)), np.zeros(len(n), np.int64), 1)], ()
            for a in sorted(asks, key=lambda a: a.keys):
                shared = next((i for i, (x, y) in enumerate(zip(last, a.keys)) if x != y), min(len(last), len(a.keys)))
                del stack[shared + 1 :]
                for k in a.keys[shared:]:
                    at, code, size = stack[-1]
                    own = codes[k][at]
                    if (known := own >= 0).all():
                        stack.append((at, *grouped(code * sizes[k] + own, size * sizes[k])))
                    else:
                        stack.append((at[known], *grouped(code[known] * sizes[k] + own[known], size * sizes[k])))
                last = a.keys
                at, code, size = stack[-1]
                if not len(at):
                    continue
                if a.t or a.s:
                    is_t, is_s = bits[at] & a.t == a.t, bits[at] & a.s == a.s
                else:
                    is_t = is_s = None
                x = y = z = 0
                if a.head >= 0:
                    if is_t is not None:
                        at, code = at[is_t], code[is_t]
                    own, live = codes[a.head][at], codes[a.head][at] >= 0
                    whole = total(code, size, n[at])
                    classes, inverse = np.unique(code[live] * sizes[a.head] + own[live], return_inverse=True)
                    count = total(inverse, len(classes), n[at][live])
                    group = classes // sizes[a.head]
                    top = np.zeros(size, np.int64)
                    np.maximum.at(top, group, count)
                    x = product(whole, whole, rows) - product(count, count, rows)
                    # A group is free of violations if all its rows have one known value.
                    y, z = int(whole[top < whole].sum()), int((whole - top).sum())
                    if kind == "members":
                        found = at[(top < whole)[code] & asked[at]]
                        hits.append((found, np.full(len(found), a.sig, np.int32)))
                else:
                    n_t = total(code, size, n[at] if is_t is None else n[at] * is_t)
                    n_s = n_t if a.t == a.s else total(code, size, n[at] * is_s)
                    x = int(n_t[n_s > 0].sum()) if a.exists else product(n_t, n_s, rows)
                    if distinct and not a.exists:
                        x -= int((n[at] if is_t is None else n[at] * (is_t & is_s)).sum())
                for c, v in zip(("sig", "x", "y", "z"), (a.sig, str(x), str(y), str(z))):
                    out[c].append(v)
        if kind == "members":
            at, sigs = (np.concatenate(c) for c in zip(*hits)) if hits else (np.zeros(0, np.int64), np.zeros(0, np.int32))
            order = np.argsort(at, kind="stable")
            rows_, starts = np.unique(at[order], return_index=True)
            if len(rows_):
                lists = pa.ListArray.from_arrays(pa.array(np.append(starts, len(at)).astype(np.int32)), pa.array(sigs[order]))
                yield from pa.table({"ids": table.column("ids").take(pa.array(rows_)), "sigs": lists}).to_batches()
            return
        yield pa.RecordBatch.from_arrays([pa.array(out["sig"], pa.int32()), *(pa.array(out[c], pa.string()) for c in "xyz")], ["sig", "x", "y", "z"])

    if kind == "members":
        return dealt.select(*columns, "bits", F.col("n").cast("long").alias("n"), "ids").mapInArrow(run, "ids array<long>, sigs array<int>")
    return dealt.select(*columns, "bits", F.col("n").cast("long").alias("n")).mapInArrow(run, "sig int, x string, y string, z string")


#: Pairs of rows that are compared at once.
PAIRS = 1 << 20


def agreeing(dealt: DataFrame, columns: list[str], place: int, before: int) -> DataFrame:
    """(mask, x, y): pairs of tuples that agree on one column and on none of `before`, by the mask of all columns on which they agree; in y those of tuples with the first bit. `dealt` has all rows of a value of the column in one task; pairs of these rows are made a million at a time."""

    def run(batches):
        read = list(batches)
        table = pa.Table.from_batches(read) if read else None
        found = {}
        if table is not None and table.num_rows:
            n, first = table.column("n").to_numpy(), table.column("bits").to_numpy() & 1
            codes = []
            for c in columns:
                x = table.column(c).combine_chunks().dictionary_encode()
                x = x.combine_chunks() if isinstance(x, pa.ChunkedArray) else x
                codes.append(x.indices.fill_null(-1).to_numpy(zero_copy_only=False).astype(np.int32))
            order = np.argsort(codes[place], kind="stable")
            n, first, codes = n[order], first[order], [c[order] for c in codes]
            # Unknown values agree with nothing, not with each other either.
            others = [np.where(c < 0, -2, c) for c in codes]
            starts = np.searchsorted(codes[place], codes[place], "left")
            counts = np.searchsorted(codes[place], codes[place], "right") - starts
            ends = np.cumsum(counts)
            exact = int(n.max()) ** 2 * max(PAIRS, int(counts.max())) < 2**53
            at = 0
            while at < len(n):
                to = max(at + 1, int(np.searchsorted(ends, (ends[at - 1] if at else 0) + PAIRS, "right")))
                many = counts[at:to]
                i = np.repeat(np.arange(at, to), many)
                j = np.arange(len(i)) - np.repeat(np.cumsum(many) - many, many) + np.repeat(starts[at:to], many)
                mask = np.zeros(len(i), np.int32)
                for k, (c, d) in enumerate(zip(codes, others)):
                    mask |= (c[i] == d[j]).astype(np.int32) << k
                w = n[i] * n[j]
                for which, weights in enumerate((w, w * (first[i] & first[j]))):
                    if exact:
                        total = np.bincount(mask, weights)
                    else:
                        total = np.zeros(1 << len(columns), np.int64)
                        np.add.at(total, mask, weights)
                    for m in np.flatnonzero(total):
                        if not m & before:
                            found.setdefault(int(m), [0, 0])[which] += int(total[m])
                at = to
        yield pa.RecordBatch.from_arrays([pa.array(list(found), pa.int32()), *(pa.array([str(v[i]) for v in found.values()], pa.string()) for i in (0, 1))], ["mask", "x", "y"])

    return dealt.select(*columns, "bits", F.col("n").cast("long").alias("n")).mapInArrow(run, "mask int, x string, y string")
