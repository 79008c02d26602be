"""Agglomeration of a verb with many clusters: scores are made a row at a time when a step may need them, never as a square.

Dot products of counts are whole numbers, so the order of their sums is free and every score equals that of the square
matrices bit by bit. For each cluster two bounds are kept: `best`, the best word score with a larger cluster, and `due`,
the highest beta step at which a larger cluster with a word score above the level's gamma passes the tag test. A step
visits the clusters that are due. Between two folds, rows are made over the clusters as they were at the last fold, and
summed by the clusters that these have gone into.
"""

from __future__ import annotations

import heapq

import numpy as np

from rolegraph.graph.combine import TOLERANCE

#: Bytes of the dense part (values that many clusters have), and of kept rows.
DENSE_BYTES = 1 << 27
ROW_BYTES = 1 << 27
#: Share of the clusters from which on a value is dense, and rows made at a time.
DENSE_SHARE = 0.07
BATCH = 128
#: Norm up to which two clusters' dot products, and all sums on the way to them, are whole numbers that single precision holds.
SINGLE = 4096.0
#: Entries that a fold sorts at a time.
FOLD = 1 << 22


def ranges(start: np.ndarray, length: np.ndarray) -> np.ndarray:
    """The numbers start, start + 1, ... of each range, one range after the other."""
    before = np.cumsum(length) - length
    return np.repeat(start - before, length) + np.arange(length.sum())


def pointers(key: np.ndarray, n: int) -> np.ndarray:
    return np.concatenate([[0], np.cumsum(np.bincount(key, minlength=n))])


class Layer:
    """Counts of one layer over the clusters of the last fold, in order of value."""

    def __init__(self, who: np.ndarray, at: np.ndarray, n: np.ndarray):
        self.who, self.at, self.n = who.astype(np.int32), at.astype(np.int32), n

    def fold(self, to: np.ndarray) -> None:
        """Cluster i is now to[i]; a value that one cluster alone has meets no other any more."""
        parts, start = [], 0
        while start < len(self.at):
            end = min(len(self.at), start + FOLD)
            if end < len(self.at):
                end = int(np.searchsorted(self.at, self.at[end], "left")) if self.at[end] != self.at[start] else int(np.searchsorted(self.at, self.at[end], "right"))
            span = slice(start, end)
            key = self.at[span].astype(np.int64) * (int(to.max()) + 1) + to[self.who[span]]
            order = np.argsort(key, kind="stable")
            key = key[order]
            first = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]]))
            n = np.add.reduceat(self.n[span][order], first)
            at, who = np.divmod(key[first], int(to.max()) + 1)
            shared = np.bincount(at - at[0])[at - at[0]] > 1
            parts.append((who[shared].astype(np.int32), at[shared].astype(np.int32), n[shared]))
            start = end
        if parts:
            self.who, self.at, self.n = (np.concatenate(x) for x in zip(*parts, strict=True))


class Words(Layer):
    """The word layer: a dense matrix of the frequent values, and lists of the others by value and by cluster."""

    def settle(self, n: int) -> None:
        fresh = np.concatenate([[True], self.at[1:] != self.at[:-1]]) if len(self.at) else np.zeros(0, bool)
        value = np.cumsum(fresh) - 1
        count = np.bincount(value) if len(value) else np.zeros(0, int)
        often = np.flatnonzero(count > DENSE_SHARE * n)
        often = often[np.argsort(-count[often], kind="stable")][: max(1, DENSE_BYTES // (4 * n))]
        place = np.full(len(count), -1)
        place[often] = np.arange(len(often))
        column = place[value]
        dense = column >= 0
        self.dense = np.zeros((n, len(often)), np.float32)
        self.dense[self.who[dense], column[dense]] = self.n[dense]
        heavy = np.sqrt(np.bincount(self.who[dense], self.n[dense] ** 2, n)) > SINGLE
        self.heavy, self.heavy_at = np.flatnonzero(heavy), np.cumsum(heavy) - 1
        self.heavy_rows = np.zeros((len(self.heavy), len(often)))
        some = dense & heavy[self.who]
        self.heavy_rows[self.heavy_at[self.who[some]], column[some]] = self.n[some]
        self.is_heavy = heavy
        rest = ~dense
        self.list_who, self.list_n, key = self.who[rest], self.n[rest], value[rest].astype(np.int32)
        self.list_start = pointers(key, len(count))
        order = np.argsort(self.list_who, kind="stable")
        self.own_at, self.own_n = key[order], self.list_n[order]
        self.own_start = pointers(self.list_who, n)

    def dense_row(self, m: np.ndarray) -> np.ndarray:
        if len(m) == 1:
            return self.heavy_rows[self.heavy_at[m[0]]] if self.is_heavy[m[0]] else self.dense[m[0]].astype(float)
        heavy = self.is_heavy[m]
        return self.dense[m[~heavy]].sum(0, dtype=float) + self.heavy_rows[self.heavy_at[m[heavy]]].sum(0)

    def rows(self, members: list[np.ndarray], upto: int) -> np.ndarray:
        """Dot products of clusters, given by what went into them, with the first `upto` clusters of the last fold."""
        mine = np.stack([self.dense_row(m) for m in members])
        single = np.sqrt((mine**2).sum(1)) <= SINGLE
        out = np.empty((len(members), upto))
        out[single] = mine[single].astype(np.float32) @ self.dense[:upto].T
        if not single.all():
            for k in range(0, upto, 1 << 12):
                out[~single, k : min(upto, k + (1 << 12))] = mine[~single] @ self.dense[k : min(upto, k + (1 << 12))].T.astype(float)
        heavy = self.heavy[self.heavy < upto]
        out[:, heavy] = mine @ self.heavy_rows[: len(heavy)].T
        for r, m in enumerate(members):
            entry = ranges(self.own_start[m], self.own_start[m + 1] - self.own_start[m])
            value, count = self.own_at[entry], self.own_n[entry]
            for k in range(0, len(value), 1 << 14):
                v = value[k : k + (1 << 14)]
                length = self.list_start[v + 1] - self.list_start[v]
                hit = ranges(self.list_start[v], length)
                out[r] += np.bincount(self.list_who[hit], self.list_n[hit] * np.repeat(count[k : k + (1 << 14)], length), len(self.dense))[:upto]
        return out


class Tags(Layer):
    """The tag layer: counts by cluster; those of clusters that have grown since the last fold as dense vectors."""

    def settle(self, n: int) -> None:
        values, self.place = np.unique(self.at, return_inverse=True)
        self.width = len(values)
        order = np.argsort(self.who, kind="stable")
        self.own_at, self.own_n = self.place[order], self.n[order]
        self.own_start = pointers(self.who, n)
        self.grown: dict[int, np.ndarray] = {}
        self.is_grown = np.zeros(n, bool)

    def vector(self, i: int) -> np.ndarray:
        if self.is_grown[i]:
            return self.grown[i]
        out, span = np.zeros(self.width), slice(self.own_start[i], self.own_start[i + 1])
        out[self.own_at[span]] = self.own_n[span]
        return out

    def merge(self, keep: int, gone: int) -> None:
        self.grown[keep] = self.vector(keep) + self.vector(gone)
        self.is_grown[keep] = True
        self.grown.pop(gone, None)

    def dots(self, i: int, others: np.ndarray) -> np.ndarray:
        vector, out = self.vector(i), np.zeros(len(others))
        grown = self.is_grown[others]
        plain = others[~grown]
        length = self.own_start[plain + 1] - self.own_start[plain]
        entry = ranges(self.own_start[plain], length)
        out[~grown] = np.bincount(np.repeat(np.arange(len(plain)), length), vector[self.own_at[entry]] * self.own_n[entry], len(plain))
        for k in np.flatnonzero(grown):
            out[k] = vector @ self.grown[int(others[k])]
        return out


class Rows:
    """Merges of one verb under the falling thresholds; clusters are numbered by falling size and folded to the live ones."""

    def __init__(self, state, plan, size_rule: str):
        n = len(state.names)
        self.plan, self.strict = plan, size_rule == "strict"
        self.order = np.lexsort((np.arange(n), -state.sizes))  # number here -> number in the state
        to = np.empty(n, int)
        to[self.order] = np.arange(n)
        self.size = state.sizes[self.order].copy()
        self.norm2, layers = {}, {}
        for x in ("lex", "pos"):
            self.norm2[x] = (np.bincount(state.who[x], state.n[x] ** 2, n) + state.rest[x])[self.order]
            layers[x] = (Words if x == "lex" else Tags)(to[state.who[x]], state.at[x], state.n[x])
        self.words, self.tags = layers["lex"], layers["pos"] if "pos" in state.layers else None
        self.best, self.due = np.zeros(n), np.zeros(n, int)
        self.log: list[tuple] = []
        self.evaluations = 0
        self.settle()

    def settle(self) -> None:
        n = len(self.order)
        self.words.settle(n)
        if self.tags:
            self.tags.settle(n)
        self.root, self.live = np.arange(n), np.ones(n, bool)
        self.members = {}
        self.kept: dict[int, np.ndarray] = {}

    def fold(self) -> None:
        """The live clusters become the ones that rows are made over."""
        stay = np.flatnonzero(self.live)
        to = np.full(len(self.live), -1)
        to[stay] = np.arange(len(stay))
        to = to[self.root]
        self.words.fold(to)
        if self.tags:
            self.tags.fold(to)
        self.order, self.size, self.best, self.due = self.order[stay], self.size[stay], self.best[stay], self.due[stay]
        self.norm2 = {x: v[stay] for x, v in self.norm2.items()}
        self.settle()

    def larger(self, i: int, upto: int | None = None) -> np.ndarray:
        """Live clusters that may absorb i."""
        z = self.size[:upto]
        more = z > self.size[i]
        if not self.strict:
            more |= (z == self.size[i]) & (self.order[:upto] < self.order[i])
        return more & self.live[:upto]

    def smaller(self, j: int) -> np.ndarray:
        """Live clusters that j may absorb."""
        less = self.size < self.size[j]
        if not self.strict:
            less |= (self.size == self.size[j]) & (self.order > self.order[j])
        return less & self.live

    def made(self, clusters: list[int], upto: int | None = None) -> np.ndarray:
        upto = len(self.order) if upto is None else upto
        self.evaluations += len(clusters) * upto
        return self.words.rows([self.members.get(i, np.array([i])) for i in clusters], upto)

    def word_scores(self, i: int, row: np.ndarray, current: bool = True) -> np.ndarray:
        if current and self.members:
            row = np.bincount(self.root, row, len(self.root))
        norm = np.sqrt(self.norm2["lex"][: len(row)])
        return np.minimum(row / np.maximum(1e-300, np.sqrt(self.norm2["lex"][i]) * norm), 1.0)

    def tag_scores(self, i: int, others: np.ndarray) -> np.ndarray:
        if self.tags is None:
            return np.ones(len(others))
        norm = np.sqrt(self.norm2["pos"])
        return np.minimum(self.tags.dots(i, others) / np.maximum(1e-300, norm[i] * norm[others]), 1.0)

    def level_of(self, tag: np.ndarray) -> np.ndarray:
        """How many of the ascending betas a tag score passes."""
        return np.searchsorted(self.betas - TOLERANCE, tag, "right")

    def bound(self) -> None:
        """`best` of every cluster, from rows over the larger ones."""
        n = len(self.order)
        for a in range(0, n, BATCH):
            batch = list(range(a, min(n, a + BATCH)))
            for i, row in zip(batch, self.made(batch, batch[-1] + 1), strict=True):
                score = self.word_scores(i, row, False)
                self.best[i] = score[self.larger(i, len(row))].max(initial=0)

    def open_level(self, gamma: float) -> None:
        """`due` of the clusters that a larger one may absorb at this gamma."""
        self.due[:] = 0
        maybe = np.flatnonzero(self.live & (self.best > gamma + TOLERANCE))
        for a in range(0, len(maybe), BATCH):
            batch = maybe[a : a + BATCH].tolist()
            for i, row in zip(batch, self.made(batch), strict=True):
                score = self.word_scores(i, row)
                self.look(i, score, self.larger(i), gamma)

    def look(self, i: int, score: np.ndarray, larger: np.ndarray, gamma: float) -> tuple[np.ndarray, np.ndarray]:
        """Sets the bounds of i from its scores; the clusters above gamma and the betas they pass."""
        self.best[i] = score[larger].max(initial=0)
        found = np.flatnonzero(larger & (score > gamma + TOLERANCE))
        passed = self.level_of(self.tag_scores(i, found)) if len(found) else np.zeros(0, int)
        self.due[i] = passed.max(initial=0)
        return found, passed

    def keep(self, j: int, row: np.ndarray) -> np.ndarray:
        self.kept.pop(j, None)
        self.kept[j] = row
        while len(self.kept) > max(4, ROW_BYTES // (8 * len(self.order))):
            self.kept.pop(next(iter(self.kept)))
        return row

    def absorb(self, j: int, i: int, row: np.ndarray, dot: float) -> np.ndarray:
        """j absorbs i; j's new row."""
        mine = self.kept.get(j)
        mine = self.made([j])[0] if mine is None else mine
        self.norm2["lex"][j] += self.norm2["lex"][i] + 2 * dot
        if self.tags:
            self.norm2["pos"][j] += self.norm2["pos"][i] + 2 * self.tags.dots(i, np.array([j]))[0]
            self.tags.merge(j, i)
        self.size[j] += self.size[i]
        self.size[i], self.live[i] = 0, False
        gone = self.members.pop(i, np.array([i]))
        self.members[j] = np.concatenate([self.members.get(j, np.array([j])), gone])
        self.root[gone] = j
        self.kept.pop(i, None)
        return self.keep(j, mine + row)

    def sweep(self, step: int, b: int, level: int, gamma: float, beta: int) -> None:
        """One pass: due clusters by falling size merge with the best larger one."""
        alive = np.flatnonzero(self.live)
        turn = np.full(len(self.live), -1)
        sequence = alive[np.lexsort((self.order[alive], -self.size[alive]))]
        turn[sequence] = np.arange(len(sequence))
        todo = [int(x) for x in turn[np.flatnonzero(self.live & (self.due >= beta))]]
        queued = np.zeros(len(sequence), bool)
        queued[todo] = True
        heapq.heapify(todo)
        rows: dict[int, np.ndarray] = {}
        while todo:
            now = heapq.heappop(todo)
            i = int(sequence[now])
            if i not in rows:
                batch = [i, *(int(sequence[x]) for x in heapq.nsmallest(BATCH - 1, todo) if int(sequence[x]) not in rows)]
                made = self.made(batch)
                rows |= zip(batch, made, strict=True)
                self.fetch(batch, made)
            row = rows.pop(i)
            score = self.word_scores(i, row)
            found, passed = self.look(i, score, self.larger(i), gamma)
            able = found[passed >= beta]
            if not len(able):
                continue
            top = able[score[able] == score[able].max()]
            j = int(min(top, key=lambda x: (-self.size[x], self.order[x])))
            self.log.append((step, b, level, int(self.order[j]), int(self.order[i]), float(score[j])))
            mine = self.absorb(j, i, row, float(row[self.root == j].sum()))
            self.touch(j, mine, gamma, beta, turn, now, todo, queued)

    def fetch(self, batch: list[int], made: np.ndarray) -> None:
        """Rows of the clusters that a batch will most likely go into, made together."""
        likely = set()
        for i, row in zip(batch, made, strict=True):
            score = np.where(self.larger(i), self.word_scores(i, row), -1)
            likely.add(int(score.argmax()))
        ask = [j for j in likely if j not in self.kept and len(self.members.get(j, ())) < 100]
        if ask:
            for j, row in zip(ask, self.made(ask), strict=True):
                self.keep(j, row)

    def touch(self, j: int, row: np.ndarray, gamma: float, beta: int, turn: np.ndarray, now: int, todo: list[int], queued: np.ndarray) -> None:
        """Bounds after j has grown: its own, and those of the clusters that it may absorb."""
        score = self.word_scores(j, row)
        self.look(j, score, self.larger(j), gamma)
        smaller = self.smaller(j)
        self.best[smaller] = np.maximum(self.best[smaller], score[smaller])
        found = np.flatnonzero(smaller & (score > gamma + TOLERANCE) & (self.due < beta))
        if not len(found):
            return
        passed = self.level_of(self.tag_scores(j, found))
        self.due[found] = np.maximum(self.due[found], passed)
        for x in turn[found[passed >= beta]]:
            if x > now and not queued[x]:
                queued[x] = True
                heapq.heappush(todo, int(x))

    def run(self) -> tuple[list[tuple], int]:
        """The merges and the number of steps that had some."""
        steps, effective = self.plan.steps, 0
        self.betas = np.unique(self.plan.beta)
        self.bound()
        at = None
        for step, level, b, beta, gamma in steps:
            if level != at:
                at = level
                if self.live.sum() < 0.8 * len(self.live):
                    self.fold()
                if not (self.best[self.live] > self.plan.gammas.min() + TOLERANCE).any():
                    break
                self.open_level(gamma)
            passed = int(np.searchsorted(self.betas, beta)) + 1
            if not (self.live & (self.due >= passed)).any():
                continue
            merges = len(self.log)
            self.sweep(step, b, level, gamma, passed)
            effective += len(self.log) > merges
            if self.live.sum() < 0.8 * len(self.live):
                self.fold()
        return self.log, effective


def merge_rows(state, plan, size_rule: str) -> tuple[list[int], list[tuple], int, int]:
    """Final cluster of each initial one, the merges, and counts of work."""
    work = Rows(state, plan, size_rule)
    log, effective = work.run()
    root = list(range(len(state.names)))
    for _, _, _, j, i, _ in log:
        root[i] = j
    final = []
    for i in range(len(root)):
        while root[i] != i:
            i = root[i]
        final.append(i)
    state.evaluations += work.evaluations
    return final, log, len(plan.steps), effective
