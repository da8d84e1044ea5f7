"""Edit similarity of many labels with labels of common beginnings: a walk down their prefix tree.

Where parts of labels are shared by most of them ("Supplier#0000...") meeting by parts makes every
pair many times over.  Here a row of the distance table is computed once for each prefix of the small
labels, for all large-side labels of one length together, and a branch ends where none can pass.
"""

from __future__ import annotations

import math
from collections import defaultdict
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa

#: Pairs that are given out at once.
AT_ONCE = 200_000


def allowed(share: float, longest: int) -> int:
    """``similarity.allowed_operations`` of one length."""
    return math.ceil(longest * share + 1e-9) - 1


def prefix_tree(labels: list[str]) -> dict:
    """Nested by character; a node's place in ``labels`` is under the empty string."""
    root: dict = {}
    for k, label in enumerate(labels):
        node = root
        for c in label:
            node = node.setdefault(c, {})
        node[""] = k
    return root


def walk(batches: Iterable[pa.RecordBatch], labels: list[str], share: float) -> Iterator[pa.RecordBatch]:
    """``big_label, small_label, ops`` of all pairs within the operations that their longer length allows."""
    tree, theirs = prefix_tree(labels), pa.array(labels, pa.string())
    by_length = defaultdict(list)
    for batch in batches:
        for label in batch.column(0).to_pylist():
            by_length[len(label)].append(label)
    for n, mine in by_length.items():
        ours, met, count = pa.array(mine, pa.string()), [], 0
        for hit in _below(tree, labels, mine, n, share):
            met.append(hit)
            count += len(hit[0])
            if count > AT_ONCE:
                yield _batch(ours, theirs, met)
                met, count = [], 0
        if met:
            yield _batch(ours, theirs, met)


def _batch(ours: pa.Array, theirs: pa.Array, met: list) -> pa.RecordBatch:
    a = np.concatenate([x for x, _, _ in met])
    b = np.concatenate([np.full(len(x), k) for x, k, _ in met])
    return pa.RecordBatch.from_arrays([ours.take(pa.array(a)), theirs.take(pa.array(b)), pa.array(np.concatenate([d for _, _, d in met]).astype(np.int32))], ["big_label", "small_label", "ops"])


def _below(tree: dict, labels: list[str], mine: list[str], n: int, share: float) -> Iterator[tuple[np.ndarray, int, np.ndarray]]:
    """Places in ``mine``, labels of length ``n``, with a place in ``labels`` and the operations.

    ``row[j - depth + k]``: operations from the prefix to the first j letters, k + 1 for more than k.
    """
    farthest = n
    while allowed(share, farthest + 1) >= farthest + 1 - n and farthest < n + 10_000:
        farthest += 1
    k = max(allowed(share, farthest), 0)
    letters = np.array([[ord(c) for c in x] for x in mine], np.uint32).reshape(len(mine), n).T.copy()
    kind = np.uint8 if k < 200 else np.uint32
    row = np.full((2 * k + 2, len(mine)), k + 1, kind)  # the last line stands for what lies beyond
    for j in range(min(n, k) + 1):
        row[j + k] = j
    stack = [(tree, 0, np.arange(len(mine)), letters, row)]
    while stack:
        node, depth, alive, letters, row = stack.pop()
        for c, below in node.items():
            if c == "":
                most = allowed(share, max(n, depth))
                if abs(n - depth) <= max(most, 0):
                    ops = row[n - depth + k]
                    some = np.flatnonzero(ops <= max(most, 0))
                    if len(some):
                        yield alive[some], below, ops[some]
                continue
            at = depth + 1
            if at > farthest:
                continue
            low, high = max(at - k, 1), min(at + k, n)  # columns with a letter
            new = np.full_like(row, k + 1)
            if at <= k:
                new[k - at] = at
            if low <= high:
                x, y = low - at + k, high - at + k + 1
                new[x:y] = np.minimum(row[x:y] + (letters[low - 1 : high] != ord(c)), row[x + 1 : y + 1] + kind(1))
            for i in range(max(low - at + k, 1), high - at + k + 1):
                np.minimum(new[i], new[i - 1] + kind(1), out=new[i])
            np.minimum(new, kind(k + 1), out=new)
            new[-1] = k + 1
            on = new.min(axis=0) <= k
            here = np.count_nonzero(on)
            if here == len(on):
                stack.append((below, at, alive, letters, new))
            elif here:
                stack.append((below, at, alive[on], letters[:, on], new[:, on]))
