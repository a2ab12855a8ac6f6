"""The mining kernel: depth-first or best-first search of prefix classes over integer bit sets.

Items are numbers in the order of falling support.  A class holds the transactions of its head item, each with the more
frequent items it has; patterns of the class are the head with any of those.  Transactions are renumbered inside the class,
so a bit set is only as long as the class.  A row may stand for several equal transactions.  Searches are generators: found patterns are handed on in chunks, so a search with
any number of results holds a chunk of them at a time.
"""

from __future__ import annotations

import heapq
from bisect import bisect_left, insort
from collections.abc import Callable, Iterator
from dataclasses import dataclass, field

import numpy as np

Pattern = tuple[tuple[int, ...], int]
#: Patterns that a search holds before it prunes them by the risen threshold, and hands them on if that is not enough.
CHUNK = 50_000
#: Classes of fewer transactions are turned into bit sets by plain loops.
SMALL = 256


@dataclass
class Board:
    """Stored patterns and the rising threshold: the n-th support of the counted ones."""

    n: int | None
    min_len: int
    threshold: int
    stored: list[Pattern] = field(default_factory=list)
    counted: list[int] = field(default_factory=list)
    evaluated: int = 0
    accepted: int = 0
    open_bytes: int = 0
    ranks: list[int] | None = None
    trace: list[int] | None = None

    def offer(self, pattern: tuple[int, ...], support: int) -> bool:
        self.evaluated += 1
        if support < self.threshold:
            return False
        self.stored.append((pattern, support))
        self.accepted += 1
        if self.ranks is not None:
            insort(self.ranks, -support)
        if self.n is not None and len(pattern) >= self.min_len:
            if len(self.counted) < self.n:
                heapq.heappush(self.counted, support)
            elif support > self.counted[0]:
                heapq.heapreplace(self.counted, support)
            if len(self.counted) == self.n:
                self.threshold = max(self.threshold, self.counted[0])
        if self.trace is not None:
            self.trace.append(self.threshold)
        return True

    def kept(self) -> list[Pattern]:
        return [x for x in self.stored if x[1] >= self.threshold]

    def full_chunk(self) -> list[Pattern] | None:
        """What to hand on before the search goes on: nothing, unless a chunk is left after pruning."""
        if len(self.stored) < CHUNK:
            return None
        self.stored = self.kept()
        return self.drain() if 2 * len(self.stored) > CHUNK else None

    def drain(self) -> list[Pattern]:
        out, self.stored = self.kept(), []
        return out


Stop = Callable[[tuple[int, ...], int, Board], bool]


def depth_limit(length: int) -> Stop:
    return lambda pattern, support, board: len(pattern) >= length


def support_ratio(share: float, supports: dict[int, int] | list[int]) -> Stop:
    """Leave a branch whose support has fallen to a share of the next head's support."""
    known = supports if isinstance(supports, dict) else dict(enumerate(supports))
    return lambda pattern, support, board: len(pattern) >= 2 and support <= share * known.get(pattern[0] + 1, 0)


def rank_fraction(share: float) -> Stop:
    """Leave a branch whose pattern enters below a share of n in the ranking so far."""
    return lambda pattern, support, board: len(pattern) >= 2 and bisect_left(board.ranks, -support) + 1 > board.n * share


Count = Callable[[int], int]


def counter(weight: np.ndarray | None) -> Count:
    """How many transactions a set of rows stands for, `weight` being those of each row."""
    if weight is None or not len(weight):
        return int.bit_count
    values = np.unique(weight).tolist()
    if len(values) == 1:
        each = values[0]
        return int.bit_count if each == 1 else lambda s: each * s.bit_count()
    if len(values) <= values[-1].bit_length():
        planes = [(v, _mask(weight == v)) for v in values]
    else:
        planes = [(1 << j, _mask(weight >> j & 1 == 1)) for j in range(values[-1].bit_length())]
    return lambda s: sum([v * (s & m).bit_count() for v, m in planes])


def _mask(bits: np.ndarray) -> int:
    return int.from_bytes(np.packbits(bits, bitorder="little").tobytes(), "little")


def bit_sets(rows: list[list[int]]) -> dict[int, int]:
    """item -> set of the transactions that have it."""
    flat = np.fromiter((i for r in rows for i in r), np.int64)
    return _bit_sets(flat, np.repeat(np.arange(len(rows)), [len(r) for r in rows]), len(rows), 1)


def _bit_sets(items: np.ndarray, rows: np.ndarray, many: int, least: int, weight: np.ndarray | None = None) -> dict[int, int]:
    """Bit sets of the items in `least` transactions or more."""
    order = np.argsort(items, kind="stable")
    items, rows = items[order], rows[order]
    at = np.flatnonzero(np.r_[True, items[1:] != items[:-1]]) if len(items) else np.zeros(0, np.int64)
    end = np.r_[at, len(items)][1:]
    held = end - at if weight is None or not len(at) else np.add.reduceat(weight[rows], at)
    out = {}
    for a, z, support in zip(at.tolist(), end.tolist(), held.tolist(), strict=True):
        if support >= least:
            bits = np.zeros(many, bool)
            bits[rows[a:z]] = True
            out[int(items[a])] = _mask(bits)
    return out


class Baskets:
    """Transactions as one flat array of ascending item numbers; with `weight`, a row stands for so many equal ones."""

    def __init__(self, flat: np.ndarray, at: np.ndarray, weight: np.ndarray | None = None):
        self.flat, self.at = flat, at
        self.weight = None if weight is None or (weight == 1).all() else weight.astype(np.int64)
        self.index: tuple | None = None  # of the last range of heads asked for

    def classes(self, low: int, high: int) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
        """(head, where its transactions begin, where the head stands) of all heads from `low` to `high`, most frequent first."""
        if self.index is None or self.index[0] != (low, high):
            place = np.flatnonzero((self.flat >= low) & (self.flat <= high))
            place = place[np.argsort(self.flat[place], kind="stable")]
            heads = self.flat[place]
            cut = np.flatnonzero(np.r_[True, heads[1:] != heads[:-1]]) if len(heads) else np.zeros(0, np.int64)
            self.index = (low, high), place, heads[cut].tolist(), np.r_[cut, len(heads)].tolist()
        _, place, heads, cut = self.index
        for head, a, z in zip(heads, cut, cut[1:], strict=False):
            own = place[a:z]
            yield head, self.at[np.searchsorted(self.at, own, side="right") - 1], own

    def weights(self, begin: np.ndarray) -> np.ndarray | None:
        return None if self.weight is None else self.weight[np.searchsorted(self.at, begin, side="right") - 1]

    def support(self, begin: np.ndarray) -> int:
        """How many transactions the rows that begin there stand for."""
        return len(begin) if self.weight is None else int(self.weights(begin).sum())

    def columns(self, begin: np.ndarray, end: np.ndarray, least: int) -> tuple[dict[int, int], Count]:
        """Bit sets of a class's items that can reach `least`, and what counts them."""
        many = len(begin)
        weight = self.weights(begin)
        count = counter(weight)
        if many < SMALL:
            sets: dict[int, int] = {}
            for k, (a, z) in enumerate(zip(begin.tolist(), end.tolist(), strict=True)):
                bit = 1 << k
                for i in self.flat[a:z].tolist():
                    sets[i] = sets.get(i, 0) | bit
            return {i: s for i, s in sets.items() if count(s) >= least}, count
        size = end - begin
        inside = np.repeat(begin - (np.cumsum(size) - size), size) + np.arange(size.sum())
        return _bit_sets(self.flat[inside], np.repeat(np.arange(many), size), many, least, weight), count


def mine_heads(baskets: Baskets, low: int, high: int, board: Board, order: str = "depth", stop: Stop | None = None) -> Iterator[list[Pattern]]:
    """All classes of the heads from `low` to `high` under one rising threshold; single items are not offered."""
    for head, begin, end in baskets.classes(low, high):
        if baskets.support(begin) >= board.threshold:
            yield from mine_class((head,), baskets, begin, end, board, order, stop)


def closed_heads(baskets: Baskets, low: int, high: int, least: int) -> Iterator[Pattern]:
    """The closed patterns whose largest item is from `low` to `high`; rows hold all items of their transactions."""
    ends = np.r_[baskets.at[1:], len(baskets.flat)]
    for head, begin, _ in baskets.classes(low, high):
        if baskets.support(begin) >= least:
            yield from closed_class((head,), baskets, begin, ends[np.searchsorted(baskets.at, begin)], least)


def closed_class(root: tuple[int, ...], baskets: Baskets, begin: np.ndarray, end: np.ndarray, least: int) -> Iterator[Pattern]:
    size = end - begin
    flat = baskets.flat[np.repeat(begin - (np.cumsum(size) - size), size) + np.arange(size.sum())]
    weight = baskets.weights(begin)
    weight = np.ones(len(begin), np.int64) if weight is None else weight
    names, place = np.unique(flat, return_inverse=True)
    kept = np.bincount(place, np.repeat(weight, size)) >= least
    names, bit = names[kept], np.cumsum(kept) - 1
    if not np.isin(root, names).all():
        return
    bits, of, keep = bit[place].tolist(), np.repeat(np.arange(len(begin)), size).tolist(), kept[place].tolist()
    sets = [0] * len(begin)
    for row, item, ok in zip(of, bits, keep, strict=True):
        if ok:
            sets[row] |= 1 << item
    at = np.searchsorted(names, root).tolist()
    ids = names.tolist()
    for found, support in mine_closed(list(zip(sets, weight.tolist(), strict=True)), sum(1 << i for i in at), at[-1], least):
        pattern = []
        while found:
            item = found.bit_length() - 1
            found ^= 1 << item
            pattern.append(ids[item])
        yield tuple(pattern), support


def mine_class(root: tuple[int, ...], baskets: Baskets, begin: np.ndarray, end: np.ndarray, board: Board, order: str = "depth", stop: Stop | None = None) -> Iterator[list[Pattern]]:
    columns, count = baskets.columns(begin, end, board.threshold)
    if columns:
        search = mine_best_first if order == "best" else mine_depth_first
        yield from search(root, (1 << len(begin)) - 1, columns, board, stop, count)


def mine_depth_first(root: tuple[int, ...], tids: int, columns: dict[int, int], board: Board, stop: Stop | None = None, count: Count = int.bit_count) -> Iterator[list[Pattern]]:
    """Evaluates all children of a node, the nearest item first, then goes down; only frequent siblings are tried below."""
    open_nodes = [(root, tids, sorted(((i, c) for i, c in columns.items() if i < root[-1]), reverse=True))]
    while open_nodes:
        node, own, wider = open_nodes.pop()
        children = []
        for item, column in wider:
            both = own & column
            support = count(both)
            if board.offer((*node, item), support):
                children.append((item, both, support))
        chunk = board.full_chunk()
        if chunk:
            yield chunk
        for k in range(len(children) - 2, -1, -1):  # the last has no sibling to be joined with; the nearest is taken next
            item, both, support = children[k]
            child = (*node, item)
            if support >= board.threshold and (stop is None or not stop(child, support, board)):
                open_nodes.append((child, both, [c[:2] for c in children[k + 1 :]]))


def mine_closed(rows: list[tuple[int, int]], root: int, core: int, least: int) -> Iterator[tuple[int, int]]:
    """(pattern, support) of the closed patterns whose items from `core` on are those of `root`; rows: (items, number of equal
    transactions), each with `root`.  Sets of items are bits of a number, the less frequent items the higher ones.

    A closed pattern is reached from one other closed pattern alone: adding an item must bring no higher one that was not
    there, else the pattern belongs to another branch.  So only closed patterns are visited.  Rows that differ in nothing below
    the last added item go on as one, with what they have in common above it.
    """
    whole = rows[0][0]
    for items, _ in rows:
        whole &= items
    support = sum([n for _, n in rows])
    if support < least or whole >> core != root >> core:
        return
    yield whole, support
    open_nodes = [(whole, core, rows)]
    while open_nodes:
        pattern, core, own = open_nodes.pop()
        below = ((1 << core) - 1) & ~pattern
        kinds: dict[int, tuple[int, int]] = {}
        for items, n in own:
            key = items & below
            if key:
                had = kinds.get(key)
                kinds[key] = (items, n) if had is None else (items & had[0], n + had[1])
        having: dict[int, list[tuple[int, int]]] = {}
        for key, row in kinds.items():
            while key:
                item = key.bit_length() - 1
                key ^= 1 << item
                if item in having:
                    having[item].append(row)
                else:
                    having[item] = [row]
        for item, some in having.items():
            support = sum([n for _, n in some])
            if support < least:
                continue
            found = some[0][0]
            for items, _ in some:
                found &= items
            if found >> item + 1 == pattern >> item + 1:
                yield found, support
                if len(some) > 1:  # a single kind of rows is the pattern itself
                    open_nodes.append((found, item, some))


def mine_best_first(root: tuple[int, ...], tids: int, columns: dict[int, int], board: Board, stop: Stop | None = None, count: Count = int.bit_count) -> Iterator[list[Pattern]]:
    """Always expands the most frequent open node; ends when no open node reaches the threshold.  Open nodes keep their transactions."""
    tie = 0
    open_nodes = [(-count(tids), tie, root, tids)]
    held = tids.bit_length() // 8
    while open_nodes:
        support, _, node, own = heapq.heappop(open_nodes)
        held -= own.bit_length() // 8
        if -support < board.threshold:
            return
        for item in sorted((i for i in columns if i < node[-1]), reverse=True):
            both = own & columns[item]
            n = count(both)
            if board.offer((*node, item), n) and not (stop is not None and stop((*node, item), n, board)):
                tie += 1
                heapq.heappush(open_nodes, (-n, tie, (*node, item), both))
                held += both.bit_length() // 8
        board.open_bytes = max(board.open_bytes, held)
        chunk = board.full_chunk()
        if chunk:
            yield chunk


def mine_whole(baskets: list[list[int]] | Baskets, supports: list[int], n: int | None, min_len: int, start: int, stop: Stop | None = None, trace: bool = False) -> Board:
    """All classes one after the other under one threshold: the order and counts of the plain sequential run, which evaluates
    items that never occur and goes down before it tries the next sibling.

    A node evaluates every more frequent item.  Those below the threshold when its class begins are below it ever after, so
    they are counted as evaluated without being looked at.
    """
    board = Board(n, min_len, start, ranks=[], trace=[] if trace else None)
    if not isinstance(baskets, Baskets):
        baskets = Baskets(np.fromiter((i for b in baskets for i in b), np.int32), np.cumsum([0, *map(len, baskets)])[:-1])
    classes = baskets.classes(0, len(supports) - 1)
    known, begin, end = next(classes, (None, None, None))
    for head in range(len(supports)):
        if head != known:
            board.offer((head,), 0)
            continue
        if board.offer((head,), baskets.support(begin)) and not (stop is not None and stop((head,), supports[head], board)):
            columns, count = baskets.columns(begin, end, board.threshold)
            order = sorted((i for i in columns if i < head), reverse=True)
            board.evaluated += head - len(order)
            path = [((head,), (1 << len(begin)) - 1, iter(range(len(order))))]
            while path:
                node, own, rest = path[-1]
                for k in rest:
                    item = order[k]
                    both = own & columns[item]
                    support = count(both)
                    child = (*node, item)
                    if board.offer(child, support) and not (stop is not None and stop(child, support, board)):
                        board.evaluated += item - (len(order) - k - 1)
                        path.append((child, both, iter(range(k + 1, len(order)))))
                        break
                else:
                    path.pop()
        known, begin, end = next(classes, (None, None, None))
    return board
