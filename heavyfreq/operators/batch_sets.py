"""Sets of items in batches of baskets, counted as whole-array operations inside a part of the stream.

A part is some batches in a row. Its baskets lie in one array of items; an
occurrence of a set is the place of its last item, from which it is extended
to the right. Occurrences of all sets of one size and all batches of the part
are extended and counted together, some millions at a time.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa

#: Extensions that are formed at once.
AT_ONCE = 1 << 22

#: How the arrays of a part are kept as bytes: by basket its size, batch and weight, and the codes of all items.
PACKED = {"size": np.int32, "code": np.int32, "batch": np.int32, "weight": np.int64}


@dataclass
class Part:
    """Baskets with their items as codes: by occurrence ``item, end`` (where its basket ends), ``batch, weight``."""

    values: pa.Array
    item: np.ndarray
    end: np.ndarray
    batch: np.ndarray
    weight: np.ndarray
    first: int
    batches: int

    @classmethod
    def of(cls, table: pa.Table, first: int, batches: int) -> Part:
        """``batch, items, w``; ``first`` is the number of the first of so many batches."""
        lists = table.column("items").combine_chunks()
        lists = lists.chunk(0) if isinstance(lists, pa.ChunkedArray) else lists
        coded = lists.flatten().dictionary_encode()
        packed = {"size": np.diff(lists.offsets.to_numpy()), "code": coded.indices.to_numpy(), "batch": table.column("batch").to_numpy() - first, "weight": table.column("w").to_numpy()}
        return cls.unpacked(coded.dictionary, packed, first, batches)

    @classmethod
    def unpacked(cls, values: pa.Array, packed: dict[str, np.ndarray], first: int, batches: int) -> Part:
        size = packed["size"].astype(np.int64)
        end = np.cumsum(size)
        return cls(values, packed["code"].astype(np.int64), np.repeat(end, size), np.repeat(packed["batch"].astype(np.int64), size), np.repeat(packed["weight"].astype(np.int64), size), first, batches)

    def packed(self) -> dict[str, np.ndarray]:
        """The arrays of ``PACKED``; baskets without items are left out, since no set lies in them."""
        begins = np.flatnonzero(np.diff(self.end, prepend=-1))
        out = {"size": np.diff(np.append(begins, len(self.end))), "code": self.item, "batch": self.batch[begins], "weight": self.weight[begins]}
        return {name: out[name].astype(kind) for name, kind in PACKED.items()}

    def only(self, kept: np.ndarray) -> Part:
        """The part with only some occurrences of items."""
        ahead = np.concatenate([[0], np.cumsum(kept)])
        return Part(self.values, self.item[kept], ahead[self.end[kept]], self.batch[kept], self.weight[kept], self.first, self.batches)

    def sums(self, key: np.ndarray, at: np.ndarray, cells: int) -> np.ndarray:
        return np.bincount(key, weights=self.weight[at], minlength=cells).astype(np.int64)


def _extended(part: Part, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For occurrences that end at these places: which of them each extension comes from, and the place it ends at."""
    left = part.end[at] - at - 1
    source = np.repeat(np.arange(len(at)), left)
    step = np.arange(len(source)) - np.repeat(np.cumsum(left) - left, left)
    return source, at[source] + 1 + step


def _distinct(key: np.ndarray, cells: int) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct keys (below ``cells``) and the place of each key among them; sorts only where the cells are many more than the keys."""
    if cells > 4 * len(key) + 1024:
        return np.unique(key, return_inverse=True)
    there = np.zeros(cells, bool)
    there[key] = True
    return np.flatnonzero(there), (np.cumsum(there) - 1)[key]


def _halves(part: Part, at: np.ndarray, node: np.ndarray, nodes: int) -> int:
    """A node before which about half of the extensions lie, or 0 where all can be formed at once (or are of one node)."""
    left = part.end[at] - at - 1
    if nodes < 2 or left.sum() <= AT_ONCE:
        return 0
    ahead = np.cumsum(np.bincount(node, weights=left, minlength=nodes))
    return int(np.clip(np.searchsorted(ahead, ahead[-1] / 2), 1, nodes - 1))


def item_counts(part: Part) -> np.ndarray:
    """Counts by item (rows) and batch."""
    cells = len(part.values) * part.batches
    return part.sums(part.item * part.batches + part.batch, np.arange(len(part.item)), cells).reshape(-1, part.batches)


def local_sets(part: Part, enter: np.ndarray, alive: np.ndarray | None, max_len: int | None) -> Iterator[np.ndarray]:
    """Sets of two items or more, as rows of codes, that reach the count to enter in some batch with all of their prefixes.

    ``alive`` (items by batch), where given, tells the items that may begin a set.
    """
    k = len(part.values)
    heavy = item_counts(part) >= np.maximum(enter, 1)
    part = part.only(heavy[part.item, part.batch])
    at = np.arange(len(part.item))
    if alive is not None:
        at = at[alive[part.item, part.batch]]
    key, node = np.unique(part.item[at] * part.batches + part.batch[at], return_inverse=True)
    todo = [(at, node, key % part.batches, np.arange(len(key)), (key // part.batches)[:, None])]
    while todo:
        at, node, batch, of, sets = todo.pop()
        if not len(at) or (max_len is not None and sets.shape[1] >= max_len):
            continue
        cut = _halves(part, at, node, len(batch))
        if cut:
            low = node < cut
            todo += [(at[low], node[low], batch[:cut], of[:cut], sets), (at[~low], node[~low] - cut, batch[cut:], of[cut:], sets)]
            continue
        source, at = _extended(part, at)
        if not len(at):
            continue
        key, place = _distinct(node[source] * k + part.item[at], len(batch) * k)
        kept = part.sums(place, at, len(key)) >= np.maximum(enter, 1)[batch[key // k]]
        if not kept.any():
            continue
        hit = kept[place]
        renumbered = np.cumsum(kept) - 1
        key = key[kept]
        names, of_new = np.unique(of[key // k] * k + key % k, return_inverse=True)
        found = np.hstack([sets[names // k], (names % k)[:, None]])
        yield found
        todo.append((at[hit], renumbered[place[hit]], batch[key // k], of_new, found))


def set_counts(part: Part, wanted: list[tuple[np.ndarray, np.ndarray]]) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Of wanted sets, by size from two on (``ids``, rows of codes), the ids that occur and their counts by batch.

    Sets whose prefix of two items or more is not wanted do not count.
    """
    k = len(part.values)
    levels: list[tuple[np.ndarray, np.ndarray]] = []
    for ids, sets in wanted:
        parent, there = sets[:, 0], np.ones(len(sets), bool)
        for j, (keys, _) in enumerate(levels):
            key = parent * k + sets[:, j + 1]
            parent = np.minimum(np.searchsorted(keys, key), max(0, len(keys) - 1))
            there &= (keys[parent] == key) if len(keys) else False
        key = (parent * k + sets[:, -1])[there]
        order = np.argsort(key)
        levels.append((key[order], ids[there][order]))
    if not levels or not len(levels[0][0]):
        return
    used, roots = np.zeros(k, bool), np.zeros(k, bool)
    roots[levels[0][0] // k] = True
    used |= roots
    for keys, _ in levels:
        used[keys % k] = True
    part = part.only(used[part.item])
    counts = [np.zeros(len(keys) * part.batches, np.int64) for keys, _ in levels]
    direct: dict[int, np.ndarray] = {}
    at = np.flatnonzero(roots[part.item])
    todo = [(at, part.item[at], 0)]
    while todo:
        at, node, depth = todo.pop()
        if not len(at) or depth == len(levels) or not len(levels[depth][0]):
            continue
        ahead = np.cumsum(part.end[at] - at - 1)
        if ahead[-1] > AT_ONCE and len(at) > 1:
            cut = int(np.clip(np.searchsorted(ahead, ahead[-1] / 2), 1, len(at) - 1))
            todo += [(at[:cut], node[:cut], depth), (at[cut:], node[cut:], depth)]
            continue
        source, to = _extended(part, at)
        key = node[source] * k + part.item[to]
        keys = levels[depth][0]
        cells = (len(levels[depth - 1][0]) if depth else k) * k
        if cells <= AT_ONCE:
            if depth not in direct:
                direct[depth] = np.full(cells, -1, np.int64)
                direct[depth][keys] = np.arange(len(keys))
            place = direct[depth][key]
            hit = place >= 0
        else:
            place = np.minimum(np.searchsorted(keys, key), len(keys) - 1)
            hit = keys[place] == key
        place, to = place[hit], to[hit]
        cell = place * part.batches + part.batch[to]
        if len(cell) * 8 < len(counts[depth]):
            np.add.at(counts[depth], cell, part.weight[to])
        else:
            counts[depth] += part.sums(cell, to, len(counts[depth]))
        todo.append((to, place, depth + 1))
    for (_, ids), c in zip(levels, counts, strict=True):
        table = c.reshape(-1, part.batches)
        some = table.any(axis=1)
        yield ids[some], table[some]


def extension_counts(part: Part, sets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Sets of one more item, as rows of codes, that some basket holds and that begin with one of the distinct ``sets`` (rows of
    codes of one size) and, in place of its last item, with another; and their counts over the whole part."""
    k, size = len(part.values), sets.shape[1]
    used = np.zeros(k, bool)
    used[sets.ravel()] = True
    part = part.only(used[part.item])
    # prefixes by size: a prefix is a key of the one before and its last item
    levels, parent = [], np.zeros(len(sets), np.int64)
    for j in range(size):
        keys, parent = np.unique(parent * k + sets[:, j], return_inverse=True)
        levels.append(keys)
    of = np.empty(len(sets), np.int64)
    of[parent] = np.arange(len(sets))
    at = np.arange(len(part.item))
    todo, keys, counts = [(at, np.zeros(len(at), np.int64), 0)], [], []
    while todo:
        at, node, depth = todo.pop()
        if depth:
            ahead = np.cumsum(part.end[at] - at - 1)
            if not len(at) or not ahead[-1]:
                continue
            if ahead[-1] > AT_ONCE and len(at) > 1:
                cut = int(np.clip(np.searchsorted(ahead, ahead[-1] / 2), 1, len(at) - 1))
                todo += [(at[:cut], node[:cut], depth), (at[cut:], node[cut:], depth)]
                continue
            source, to = _extended(part, at)
            node = node[source]
        else:
            to = at
        if depth < size:
            place, hit = _found(levels[depth], node * k + part.item[to], (len(levels[depth - 1]) if depth else 1) * k)
            todo.append((to[hit], place[hit], depth + 1))
            continue
        hit = _found(levels[-1], levels[-1][node] // k * k + part.item[to], (len(levels[-2]) if size > 1 else 1) * k)[1]
        key, place = _distinct(node[hit] * k + part.item[to[hit]], len(sets) * k)
        keys.append(key)
        counts.append(part.sums(place, to[hit], len(key)))
    if not keys:
        return np.zeros((0, size + 1), np.int64), np.zeros(0, np.int64)
    key, place = (keys[0], None) if len(keys) == 1 else np.unique(np.concatenate(keys), return_inverse=True)
    total = counts[0] if place is None else np.bincount(place, weights=np.concatenate(counts), minlength=len(key)).astype(np.int64)
    return np.hstack([sets[of[key // k]], (key % k)[:, None]]), total


def _found(keys: np.ndarray, key: np.ndarray, cells: int) -> tuple[np.ndarray, np.ndarray]:
    """The place of each key (below ``cells``) among sorted keys, and whether it is there."""
    if cells <= AT_ONCE:
        direct = np.full(cells, -1, np.int64)
        direct[keys] = np.arange(len(keys))
        place = direct[key]
        return place, place >= 0
    place = np.minimum(np.searchsorted(keys, key), len(keys) - 1)
    return place, keys[place] == key
