"""The versioned count tree's pages, in the Python worker: insertion in x order, duplication, version copies, key splits.

Rows leave in one flat form; `kind` tells branch entries, leaf entries, pages and root directory rows apart.
"""

from __future__ import annotations

import math
from bisect import bisect_left, bisect_right

INF = math.inf
FIRST = -1  # separator sequence number: no equal y lies below
FIELDS = ("kind", "level", "page", "key_y", "key_seq", "x_start", "x_end", "agg", "wsum", "child", "n_entries", "n_born", "n_end")


class Page:
    """Live entries in key order.  Leaf: keys (y, seq), starts, weights.  Branch: also counts and children."""

    __slots__ = ("agg", "born", "child", "keys", "level", "n_born", "n_entries", "number", "starts", "sums")

    def __init__(self, number: int, level: int, born: float):
        self.number, self.level, self.born = number, level, born
        self.keys: list = []
        self.starts: list = []
        self.sums: list = []
        self.agg: list = []
        self.child: list = []
        self.n_entries = self.n_born = 0

    def take(self, other: Page, low: int, high: int, start: float) -> None:
        """Copies of another page's live entries, alive from `start` on."""
        self.keys, self.sums = other.keys[low:high], other.sums[low:high]
        self.starts = [start] * (high - low)
        if self.level:
            self.agg, self.child = other.agg[low:high], other.child[low:high]
        self.n_entries = self.n_born = high - low


class Store:
    """One tree.  `aggregates=False` leaves entry duplication out: the plain multi-version B-tree."""

    def __init__(self, leaf_cap: int, branch_cap: int, rho: float, coalesce: bool = True, aggregates: bool = True):
        self.leaf_cap, self.branch_cap, self.rho = leaf_cap, branch_cap, rho
        self.coalesce, self.aggregates = coalesce, aggregates
        self.pages: dict[int, Page] = {}
        self.count = self.accesses = 0
        self.rows: list[tuple] = []
        self.root = self._new(0, -INF)
        self.root_from = -INF

    def _new(self, level: int, born: float) -> Page:
        page = Page(self.count, level, born)
        self.count += 1
        self.pages[page.number] = page
        return page

    # -- rows ------------------------------------------------------------
    def _row(self, kind: str, level: int, page: int, key=(None, None), start=None, end=None, agg=None, wsum=None, child=None, n=(None, None, None)) -> None:
        self.rows.append((kind, level, page, key[0], key[1], start, end, agg, wsum, child, *n))

    def _entries_out(self, page: Page, end: float) -> None:
        kind = "branch" if page.level else "leaf"
        for i, key in enumerate(page.keys):
            if page.level:
                if end is None or page.starts[i] < end:  # an entry that lived for no length of x leaves no row
                    self._row(kind, page.level, page.number, key, page.starts[i], end, page.agg[i], page.sums[i], page.child[i])
            else:
                self._row(kind, 0, page.number, key, page.starts[i], None, 1, page.sums[i])

    def _die(self, page: Page, x: float) -> None:
        """The page's last rows; a page that lived for no length of x has closed no entry and leaves none."""
        if page.born < x:
            self._entries_out(page, x)
            self._row("page", page.level, page.number, start=page.born, end=x, n=(page.n_entries, page.n_born, len(page.keys)))
        del self.pages[page.number]

    # -- descent and insertion ----------------------------------------------
    @staticmethod
    def descend(page: Page, key: tuple) -> int:
        """The live entry with the greatest key at or below; the leftmost takes what lies below all."""
        return max(0, bisect_right(page.keys, key) - 1)

    def insert(self, x: float, y: float, seq: int, w) -> None:
        found = self._insert(self.root, x, (y, seq), w)
        if found is None:
            return
        old = self.root
        if len(found) == 1:
            self.root = self.pages[found[0][3]]
        else:
            self.root = self._new(old.level + 1, x)
            self._open(self.root, 0, x, found)
            self.root.n_born = len(found)
        if self.root_from < x:
            self._row("root", old.level, old.number, start=self.root_from, end=x)
        self.root_from = x

    def _insert(self, page: Page, x: float, key: tuple, w) -> list | None:
        """Insert below a page; None, or the (key, agg, sum, child) entries of the pages that replace it."""
        self.accesses += 1
        if page.level == 0:
            at = bisect_left(page.keys, key)
            page.keys.insert(at, key)
            page.starts.insert(at, x)
            page.sums.insert(at, w)
            page.n_entries += 1
            return self._split_leaf(page, x) if page.n_entries > self.leaf_cap else None
        at = self.descend(page, key)
        new = self._insert(self.pages[page.child[at]], x, key, w)
        if new is None:
            self._bump(page, at, x, w)
        else:
            self._replace_child(page, at, x, new)
        return self._split_branch(page, x) if page.n_entries > self.branch_cap else None

    def _bump(self, page: Page, at: int, x: float, w) -> None:
        """Count one more below: in place if the entry starts at x, else by closing it and adding a live copy."""
        if self.aggregates and not (self.coalesce and page.starts[at] == x):
            self._row("branch", page.level, page.number, page.keys[at], page.starts[at], x, page.agg[at], page.sums[at], page.child[at])
            page.starts[at] = x
            page.n_entries += 1
        page.agg[at] += 1
        page.sums[at] += w

    def _open(self, page: Page, at: int, x: float, new: list) -> None:
        page.keys[at:at] = [e[0] for e in new]
        page.starts[at:at] = [x] * len(new)
        page.agg[at:at] = [e[1] for e in new]
        page.sums[at:at] = [e[2] for e in new]
        page.child[at:at] = [e[3] for e in new]
        page.n_entries += len(new)

    def _replace_child(self, page: Page, at: int, x: float, new: list) -> None:
        # the lower page keeps the separator, but the leftmost one may hold keys below it
        new = [(min(page.keys[at], new[0][0]), *new[0][1:]), *new[1:]]
        if page.starts[at] < x:
            self._row("branch", page.level, page.number, page.keys[at], page.starts[at], x, page.agg[at], page.sums[at], page.child[at])
        else:
            page.n_entries -= 1
        for column in (page.keys, page.starts, page.agg, page.sums, page.child):
            del column[at]
        self._open(page, at, x, new)

    # -- structural changes ---------------------------------------------------
    def _copies(self, page: Page, x: float, cuts: list[int]) -> list:
        """New pages for the stretches of live entries between the cuts, as entries for the parent."""
        out = []
        for low, high in zip(cuts, cuts[1:]):
            new = self._new(page.level, x)
            new.take(page, low, high, x)
            if page.level:
                key, agg = new.keys[0], sum(new.agg)
            else:
                y, seq = new.keys[0]
                key, agg = (y, FIRST if low and page.keys[low - 1][0] < y else seq), high - low
            total = new.sums[0]
            for s in new.sums[1:]:
                total += s
            out.append((key, agg, total, new.number))
        self._die(page, x)
        return out

    def _split_leaf(self, page: Page, x: float) -> list:
        """Every entry of a leaf is alive, so a version copy always splits; the lower page takes the smaller half."""
        n = len(page.keys)
        return self._copies(page, x, [0, n // 2, n])

    def _split_branch(self, page: Page, x: float) -> list:
        """A version copy; a key split only if too many entries are alive."""
        n = len(page.keys)
        return self._copies(page, x, [0, n // 2, n] if n > self.rho * self.branch_cap else [0, n])

    def finish(self) -> list[tuple]:
        """All rows, live pages included (x_end null)."""
        self._row("root", self.root.level, self.root.number, start=self.root_from)
        return self._live_rows()

    def _live_rows(self) -> list[tuple]:
        for page in list(self.pages.values()):
            self._entries_out(page, None)
            self._row("page", page.level, page.number, start=page.born, n=(page.n_entries, page.n_born, len(page.keys)))
        self._row("cost", 0, -1, agg=self.accesses)
        return self.rows


class Lower(Store):
    """The subtrees below some neighbouring live pages of one level; what replaces those pages leaves as rows of kind `new`."""

    def insert(self, x: float, y: float, seq: int, w) -> None:
        at = max(0, bisect_right(self.keys, (y, seq)) - 1)
        new = self._insert(self.pages[self.tops[at]], x, (y, seq), w)
        if new is None:
            return
        for i, (key, agg, total, child) in enumerate(new):
            self._row("new", i, seq, key, x, None, agg, total, child)
        self.keys[at : at + 1] = [min(self.keys[at], new[0][0]), *[e[0] for e in new[1:]]]
        self.tops[at : at + 1] = [e[3] for e in new]

    def finish(self) -> list[tuple]:
        return self._live_rows()


class Upper(Store):
    """The levels from `bottom` on; `new` holds what the subtrees below made of the page that the next point comes to, or None."""

    def _insert(self, page: Page, x: float, key: tuple, w) -> list | None:
        if page.level > self.bottom:
            return super()._insert(page, x, key, w)
        self.accesses += 1
        at = self.descend(page, key)
        if self.new is None:
            self._bump(page, at, x, w)
        else:
            self._replace_child(page, at, x, self.new)
        return self._split_branch(page, x) if page.n_entries > self.branch_cap else None


def split(store: Store, parts: int) -> tuple[Upper, list[tuple[float, Lower]]]:
    """A tree's live pages as its upper levels and at most `parts` runs of subtrees, each with its first y.

    The cut is below the highest pages that have enough children for all parts, or below the lowest ones.
    """
    layer, cut = [store.root], store.root.level - 1
    entries = lambda pages: [(k, c) for p in pages for k, c in zip(p.keys, p.child)]
    while cut > 0 and len(entries(layer)) < parts // 2:
        layer, cut = [store.pages[c] for _, c in entries(layer)], cut - 1
    tops = entries(layer)
    shape = (store.leaf_cap, store.branch_cap, store.rho, store.coalesce, store.aggregates)
    upper = Upper(*shape)
    upper.pages = {n: p for n, p in store.pages.items() if p.level > cut}
    upper.bottom, upper.new, upper.count, upper.accesses = cut + 1, None, store.count, store.accesses
    upper.root, upper.root_from, upper.rows = store.root, store.root_from, []
    out, runs = [], min(parts, len(tops))
    for i in range(runs):
        own = tops[i * len(tops) // runs : (i + 1) * len(tops) // runs]
        lower = Lower(*shape)
        lower.keys, lower.tops = [k for k, _ in own], [c for _, c in own]
        lower.pages, lower.root, lower.count, lower.rows = {}, None, (i + 1) << 40, []
        below = list(lower.tops)
        while below:
            page = store.pages[below.pop()]
            lower.pages[page.number] = page
            below += page.child
        out.append((own[0][0][0], lower))
    return upper, out


def example_store(capacity: int = 6) -> Store:
    """The worked example's twelve-point tree, which is given and not built."""
    s = Store(capacity, capacity, 0.5)
    del s.pages[0]
    s.root = s._new(1, 1.0)
    s.root_from = -INF
    groups = [(1.0, [(1, 5), (1, 8), (1, 13), (1, 25), (1, 27), (1, 39)]), (5.0, [(5, 43), (5, 48), (5, 52)]), (10.0, [(10, 72), (10, 78), (10, 83)])]
    seq = 0
    for born, members in groups:
        leaf = s._new(0, born)
        for x, y in members:
            seq += 1
            leaf.keys.append((float(y), seq))
            leaf.starts.append(float(x))
            leaf.sums.append(100)
        leaf.n_entries = leaf.n_born = len(members)
        s.root.keys.append((float(members[0][1]), FIRST))
        s.root.starts.append(born)
        s.root.agg.append(len(members))
        s.root.sums.append(100 * len(members))
        s.root.child.append(leaf.number)
    s.root.n_entries = s.root.n_born = 3
    return s
