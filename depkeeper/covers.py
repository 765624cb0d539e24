"""The two covers of a relation's functional dependencies, as sets of column masks.

A dependency is (lhs, rhs): a mask with bit i for column i, and a column's number.
Masks are Python integers, so relations may have any number of columns. Covers
live on the driver: their size depends on the columns, not on the rows.
"""

from __future__ import annotations

from collections import Counter, defaultdict
from collections.abc import Iterable, Iterator

Fd = tuple[int, int]


def bits(mask: int) -> Iterator[int]:
    while mask:
        low = mask & -mask
        yield low.bit_length() - 1
        mask ^= low


def is_generalisation(a: Fd, b: Fd) -> bool:
    """Whether a says more than b: same right side, strictly fewer columns on the left."""
    return a[1] == b[1] and a[0] != b[0] and a[0] & b[0] == a[0]


def is_trivial(fd: Fd) -> bool:
    return bool(fd[0] >> fd[1] & 1)


def children(mask: int, m: int) -> list[int]:
    """The direct supersets of a lattice node."""
    return [mask | 1 << i for i in range(m) if not mask >> i & 1]


def parents(mask: int) -> list[int]:
    """The direct subsets of a lattice node."""
    return [mask ^ 1 << i for i in bits(mask)]


class _Node:
    __slots__ = ("kids", "ends", "held")

    def __init__(self):
        self.kids: dict[int, _Node] = {}
        self.ends = 0  # right sides of left sides that end here
        self.held = 0  # right sides anywhere below, ends included


class CoverTree:
    """A prefix tree of left sides; every look-up skips branches that do not hold the right side."""

    def __init__(self, fds: Iterable[Fd] = ()):
        self._root, self._size = _Node(), 0
        self.net: dict[Fd, int] = {}  # 1 for what came, -1 for what went since ``mark``
        self.sizes: Counter[int] = Counter()  # entries by number of columns on the left
        for lhs, rhs in fds:
            self.add(lhs, rhs)
        self.mark()

    def mark(self) -> None:
        """Changes are counted from here on."""
        self.net = {}

    def _moved(self, fd: Fd, by: int) -> None:
        if n := self.net.pop(fd, 0) + by:
            self.net[fd] = n
        self._size += by
        self.sizes[fd[0].bit_count()] += by

    def came(self) -> set[Fd]:
        return {fd for fd, n in self.net.items() if n > 0}

    def went(self) -> set[Fd]:
        return {fd for fd, n in self.net.items() if n < 0}

    def __len__(self) -> int:
        return self._size

    def __contains__(self, fd: Fd) -> bool:
        node = self._root
        for i in bits(fd[0]):
            if (node := node.kids.get(i)) is None:
                return False
        return bool(node.ends >> fd[1] & 1)

    def __iter__(self) -> Iterator[Fd]:
        stack = [(self._root, 0)]
        while stack:
            node, lhs = stack.pop()
            for rhs in bits(node.ends):
                yield lhs, rhs
            stack += [(kid, lhs | 1 << i) for i, kid in node.kids.items()]

    def add(self, lhs: int, rhs: int) -> bool:
        mark, path = 1 << rhs, [self._root]
        for i in bits(lhs):
            path.append(path[-1].kids.setdefault(i, _Node()))
        if path[-1].ends & mark:
            return False
        path[-1].ends |= mark
        for node in path:
            node.held |= mark
        self._moved((lhs, rhs), 1)
        return True

    def remove(self, lhs: int, rhs: int) -> bool:
        if (lhs, rhs) not in self:
            return False
        mark, path = 1 << rhs, [(self._root, -1)]
        for i in bits(lhs):
            path.append((path[-1][0].kids[i], i))
        path[-1][0].ends &= ~mark
        for at in range(len(path) - 1, -1, -1):
            node, i = path[at]
            if at and not node.kids and not node.ends:
                del path[at - 1][0].kids[i]
            elif not node.ends & mark and not any(k.held & mark for k in node.kids.values()):
                node.held &= ~mark
        self._moved((lhs, rhs), -1)
        return True

    def subsets(self, lhs: int, rhs: int) -> Iterator[int]:
        """Stored left sides of rhs within ``lhs``, itself included."""
        stack = [(self._root, 0)]
        while stack:
            node, have = stack.pop()
            if node.ends >> rhs & 1:
                yield have
            stack += [(kid, have | 1 << i) for i, kid in node.kids.items() if lhs >> i & 1 and kid.held >> rhs & 1]

    def supersets(self, lhs: int, rhs: int) -> Iterator[int]:
        """Stored left sides of rhs that hold ``lhs``, itself included."""
        stack = [(self._root, 0, lhs)]
        while stack:
            node, have, need = stack.pop()
            if not need and node.ends >> rhs & 1:
                yield have
            first = (need & -need).bit_length() - 1 if need else None
            for i, kid in node.kids.items():
                if kid.held >> rhs & 1 and (first is None or i <= first):
                    stack.append((kid, have | 1 << i, need & ~(1 << i)))

    def has_subset(self, lhs: int, rhs: int) -> bool:
        return next(self.subsets(lhs, rhs), None) is not None

    def has_superset(self, lhs: int, rhs: int) -> bool:
        return next(self.supersets(lhs, rhs), None) is not None

    def level(self, size: int) -> dict[int, int]:
        """Left sides of that many columns, each with the mask of its right sides."""
        out: dict[int, int] = {}
        stack = [(self._root, 0, size)]
        while stack:
            node, lhs, left = stack.pop()
            if not left:
                if node.ends:
                    out[lhs] = node.ends
            else:
                stack += [(kid, lhs | 1 << i, left - 1) for i, kid in node.kids.items()]
        return out


def implies(positive: CoverTree, fd: Fd) -> bool:
    """Whether a dependency follows from the minimal ones."""
    return is_trivial(fd) or positive.has_subset(*fd)


def minimal_transversals(edges: Iterable[int]) -> set[int]:
    """All minimal sets that meet every edge, one edge at a time (Berge)."""
    found = {0}
    for edge in sorted(set(edges), key=int.bit_count):
        meet = {t for t in found if t & edge}
        grown = {t | 1 << i for t in found - meet for i in bits(edge)}
        found = meet | {g for g in grown if not any(t & g == t for t in meet)}
    return found


def _by_rhs(m: int, cover: Iterable[Fd]) -> list[list[int]]:
    out: list[list[int]] = [[] for _ in range(m)]
    for lhs, rhs in cover:
        out[rhs].append(lhs)
    return out


def negative_from_positive(m: int, positive: Iterable[Fd]) -> CoverTree:
    """All maximal non-dependencies. A left side fails exactly if the columns it leaves out meet every minimal valid one."""
    neg = CoverTree()
    for rhs, valid in enumerate(_by_rhs(m, positive)):
        others = (1 << m) - 1 & ~(1 << rhs)
        for left_out in minimal_transversals(valid):
            neg.add(others & ~left_out, rhs)
    return neg


def positive_from_negative(m: int, negative: Iterable[Fd]) -> CoverTree:
    """All minimal dependencies. A left side is valid exactly if it meets what every maximal failing one leaves out."""
    pos = CoverTree()
    for rhs, failing in enumerate(_by_rhs(m, negative)):
        others = (1 << m) - 1 & ~(1 << rhs)
        for lhs in minimal_transversals(others & ~x for x in failing):
            pos.add(lhs, rhs)
    return pos


def maximal_masks(masks: Iterable[int]) -> list[int]:
    out: list[int] = []
    for x in sorted(set(masks), key=int.bit_count, reverse=True):
        if not any(x & y == x for y in out):
            out.append(x)
    return out


def positive_from_agree_sets(m: int, agree: Iterable[int]) -> CoverTree:
    """Dependency induction: a pair that agrees on a set breaks each dependency from within it to a column outside."""
    agree = set(agree)
    negative = [(x, rhs) for rhs in range(m) for x in maximal_masks(a for a in agree if not a >> rhs & 1)]
    return positive_from_negative(m, negative)


class Covers:
    """Both covers with the pairs of rows that prove non-dependencies, and the two ways in which they change.

    Pairs are found by either of their rows, and non-dependencies without a pair
    are kept apart, so a batch of deletes touches only what it makes unproved.
    """

    def __init__(self, m: int, positive: Iterable[Fd], negative: Iterable[Fd] | None = None):
        self.m = m
        self.pos = CoverTree(positive)
        self.neg = CoverTree(negative) if negative is not None else negative_from_positive(m, self.pos)
        self.neg.mark()
        self.witness: dict[Fd, tuple[int, int]] = {}
        self._of_row: defaultdict[int, set[Fd]] = defaultdict(set)
        self._unproved: defaultdict[int, set[Fd]] = defaultdict(set)
        for fd in self.neg:
            self._unproved[fd[0].bit_count()].add(fd)
        self.changed_witness: set[Fd] = set()
        self.flips = 0

    def prove(self, fd: Fd, pair: tuple[int, int]) -> None:
        """Attaches a pair of rows that agree on the left and differ on the right."""
        self.forget(fd)
        self.witness[fd] = pair
        for rid in pair:
            self._of_row[rid].add(fd)
        self._unproved[fd[0].bit_count()].discard(fd)
        self.changed_witness.add(fd)

    def forget(self, fd: Fd) -> None:
        if pair := self.witness.pop(fd, None):
            for rid in pair:
                held = self._of_row[rid]
                held.discard(fd)
                if not held:
                    del self._of_row[rid]
            self.changed_witness.add(fd)

    def expire(self, dead: Iterable[int]) -> int:
        """Drops the pairs that lose a row; returns how many non-dependencies that leaves unproved."""
        lost = {fd for rid in dead for fd in self._of_row.get(rid, ())}
        for fd in lost:
            self.forget(fd)
            self._unproved[fd[0].bit_count()].add(fd)
        return len(lost)

    def unproved(self, size: int) -> dict[int, int]:
        """Left sides of that many columns of non-dependencies without a pair, each with the mask of its right sides."""
        out: dict[int, int] = {}
        for lhs, rhs in self._unproved[size]:
            out[lhs] = out.get(lhs, 0) | 1 << rhs
        return out

    def _drop_neg(self, lhs: int, rhs: int) -> None:
        self.neg.remove(lhs, rhs)
        self.forget((lhs, rhs))
        self._unproved[lhs.bit_count()].discard((lhs, rhs))

    def _add_neg(self, lhs: int, rhs: int) -> None:
        if self.neg.add(lhs, rhs):
            self._unproved[lhs.bit_count()].add((lhs, rhs))

    def fails(self, lhs: int, rhs: int, witness: tuple[int, int] | None = None) -> int:
        """Records lhs -> rhs as broken; returns how many minimal dependencies that took away."""
        broken = list(self.pos.subsets(lhs, rhs))
        for x in broken:
            self.pos.remove(x, rhs)
        free = (1 << self.m) - 1 & ~lhs & ~(1 << rhs)
        for x in broken:
            for i in bits(free):
                wider = x | 1 << i
                if not self.pos.has_subset(wider, rhs):
                    self.pos.add(wider, rhs)
        self.flips += len(broken)
        if broken and not self.neg.has_superset(lhs, rhs):
            for x in list(self.neg.subsets(lhs, rhs)):
                self._drop_neg(x, rhs)
            self._add_neg(lhs, rhs)
        if witness and (lhs, rhs) in self.neg:
            self.prove((lhs, rhs), witness)
        return len(broken)

    def holds(self, lhs: int, rhs: int) -> int:
        """Records lhs -> rhs as valid; returns how many maximal non-dependencies that took away."""
        resolved = list(self.neg.supersets(lhs, rhs))
        for x in resolved:
            self._drop_neg(x, rhs)
        for x in resolved:
            for i in bits(lhs):
                narrower = x & ~(1 << i)
                if not self.neg.has_superset(narrower, rhs):
                    self._add_neg(narrower, rhs)
        self.flips += len(resolved)
        if resolved and not self.pos.has_subset(lhs, rhs):
            for x in list(self.pos.supersets(lhs, rhs)):
                self.pos.remove(x, rhs)
            self.pos.add(lhs, rhs)
        return len(resolved)
