"""Sweeps that update counts with every token, worked out a block of tokens at a time.

A token's draw depends on the labels of all tokens before it.  A block starts from a
guess of its labels; every token is drawn from the counts it would see under that
guess (running sums of the changes before it), which makes the next guess.  A guess
that comes back unchanged is what token by token gives: the first token never depends
on the guess, and with the first n right the next is right too.  So each round
settles one token at least, and most blocks end after a few.  Each token has numbers
of its own to draw with, hence labels do not depend on where blocks end.
"""

from __future__ import annotations

import numpy as np

from topicforge.functions.tables import alias_rows, draw_tree_columns, pick_columns, tree_columns

#: Cells of tokens x topics in a block, and the tokens it has at least and at most.
CELLS = 1 << 15
LEAST, MOST = 128, 4096
NEVER = 1 << 40


def _groups(key: np.ndarray) -> tuple[np.ndarray | None, np.ndarray, np.ndarray]:
    """(members, first, at): rows of keys that occur more than once, by key and then place; for each where its key's members begin; for each
    row which member it is, else one past them.  members is None for all rows as they are, where keys lie together.
    """
    opens = np.append(True, key[1:] != key[:-1])
    starts = np.flatnonzero(opens)
    if len(np.unique(key[starts])) == len(starts):
        return None, starts[np.cumsum(opens) - 1], np.arange(len(key))
    at = np.argsort(key, kind="stable")
    opens = np.append(True, key[at[1:]] != key[at[:-1]])
    group = np.cumsum(opens) - 1
    at = at[np.bincount(group)[group] > 1]
    opens = np.append(True, key[at[1:]] != key[at[:-1]])[: len(at)]
    back = np.full(len(key), len(at))
    back[at] = np.arange(len(at))
    return at, np.flatnonzero(opens)[np.cumsum(opens) - 1], back


class Block:
    """A run of tokens in order, and the counts (topic, token) each of them sees under a guess of their labels, its own token left out."""

    def __init__(self, c, at: int, order: np.ndarray, u: np.ndarray):
        self.c, self.at, self.u, self.i = c, at, u, order
        self.row = np.arange(len(order))
        self.d, self.w, self.old = c.d[order], c.w[order], c.z[order]
        self.by_doc, self.by_word = _groups(self.d), _groups(self.w)
        self.base = [c.cd[self.d].T.astype(float, order="C"), c.cw[self.w].T.astype(float, order="C"), np.repeat(c.ck[:, None].astype(float), len(order), 1)]
        for counts in self.base:
            counts[self.old, self.row] -= 1
        self.rounds = 0

    def guess(self, s: np.ndarray) -> None:
        self.s = s
        self.rounds += 1
        if (s == self.old).all():
            self.cd, self.cw, self.ck = self.base
            return
        change = np.zeros(self.base[0].shape, np.int32)
        change[s, self.row] += 1
        change[self.old, self.row] -= 1
        before = np.cumsum(change, 1, dtype=np.int32)
        before -= change
        self.ck = self.base[2] + before
        for name, base, (members, first, at) in (("cd", self.base[0], self.by_doc), ("cw", self.base[1], self.by_word)):
            if members is None:
                seen = base + (before - before.take(first, 1, mode="clip"))
            elif not len(members):
                seen = base
            else:
                part = change.take(members, 1, mode="clip")
                upto = np.zeros((len(part), len(members) + 1), np.int32)  # the last column is of rows that stand alone
                np.cumsum(part, 1, dtype=np.int32, out=upto[:, :-1])
                upto[:, :-1] -= part
                upto[:, :-1] -= upto.take(first, 1, mode="clip")
                seen = base + upto.take(at, 1, mode="clip")
            setattr(self, name, seen)

    def commit(self) -> None:
        c, moved = self.c, np.flatnonzero(self.s != self.old)
        old, new = self.old[moved], self.s[moved]
        c.z[self.i[moved]] = new
        for counts, key in ((c.cd, self.d[moved]), (c.cw, self.w[moved])):
            np.subtract.at(counts, (key, old), 1)
            np.add.at(counts, (key, new), 1)
        c.ck += np.bincount(new, minlength=len(c.ck)) - np.bincount(old, minlength=len(c.ck))


def work_through(c, rng: np.random.Generator, order: np.ndarray, sampler, block: int | None = None) -> None:
    size = block or min(max(CELLS // c.p.k, LEAST), MOST)
    for at in range(0, len(order), size):
        part = order[at : at + size]
        b = Block(c, at, part, rng.random((len(part), sampler.draws)).T.copy())
        s, steady = b.old, False
        sampler.begin(b)
        while True:
            b.guess(s)
            new, steady = sampler.draw(b)
            if steady and (new == s).all():
                break
            s = new
        sampler.end(b)
        b.commit()


class Sampler:
    """One kind of draw: `draw` gives the labels under a guess, and whether all else it depends on has come back unchanged."""

    draws = 1

    def __init__(self, c):
        self.c, self.alpha = c, c.alpha[:, None]

    def begin(self, b: Block) -> None:
        pass

    def draw(self, b: Block) -> tuple[np.ndarray, bool]:
        raise NotImplementedError

    def end(self, b: Block) -> None:
        pass


class Collapsed(Sampler):
    def draw(self, b):
        upto = np.cumsum((b.cd + self.alpha) * (b.cw + self.c.beta) / (b.ck + self.c.bar), 0)
        return pick_columns(upto, b.u[0] * upto[-1]), True

    def end(self, b):
        self.c.reads += b.cd.size


class Bucket(Sampler):
    def draw(self, b):
        c, under = self.c, b.ck + self.c.bar
        parts = [np.cumsum(x, 0) for x in (b.cw * (b.cd + self.alpha) / under, c.beta * b.cd / under, self.alpha * c.beta / under)]
        q, r, smooth = (x[-1] for x in parts)
        u = b.u[0] * (q + r + smooth)
        kind = [u < q, u < q + r]
        return np.select(kind, [pick_columns(parts[0], u), pick_columns(parts[1], u - q)], pick_columns(parts[2], u - q - r)), True

    def end(self, b):
        present = int((b.cw > 0).sum() + (b.cd > 0).sum())
        self.c.reads += present
        self.c.random += present


class Tree(Sampler):
    draws = 2

    def draw(self, b):
        c = self.c
        word = (b.cw + c.beta) / (b.ck + c.bar)
        upto = np.cumsum(b.cd * word, 0)
        mass, node = upto[-1], tree_columns(self.alpha * word)
        own = b.u[0] * (mass + node[1]) < mass
        new, rest = pick_columns(upto, b.u[1] * mass), np.flatnonzero(~own)
        new[rest] = draw_tree_columns(node, b.u[1][rest], c.p.k, rest)
        return new, True

    def end(self, b):
        present = int((b.cd > 0).sum())
        self.c.reads += present
        self.c.random += present


class Tables:
    """Alias tables of words, as they were when they were last made; `due` says how many uses a word's table has left."""

    @staticmethod
    def empty(words: int, k: int) -> dict[str, np.ndarray]:
        high = np.int16 if k < 1 << 15 else np.int32
        return {"stale": np.zeros((words, k)), "cut": np.zeros((words, k)), "high": np.zeros((words, k), high), "due": np.zeros(words, np.int64)}

    def __init__(self, c, kept: dict[str, np.ndarray] | None, uses: int):
        self.kept = self.empty(len(c.words), c.p.k) if kept is None else kept
        self.uses, self.k = uses, c.p.k

    def begin(self, b: Block) -> None:
        self.at = np.argsort(b.w, kind="stable")
        key = b.w[self.at]
        opens = np.append(True, key[1:] != key[:-1])
        self.first = np.flatnonzero(opens)
        self.end = np.append(self.first[1:], len(key))
        self.group = np.cumsum(opens) - 1
        self.words = key[self.first]
        self.stale = self.kept["stale"][b.w].T.copy()

    def renewed(self, units: np.ndarray) -> None:
        """Which tokens make their word's table anew, if tokens use tables so many times each; and whose table each token sees."""
        own = units[self.at]
        upto = np.cumsum(own) - own
        upto -= upto[self.first][self.group]
        far = int(own.sum()) + self.uses + 1 if self.uses < NEVER else int(own.sum()) + 1
        code = self.group * (far + 1) + upto
        target, left = np.minimum(self.kept["due"][self.words], far), np.arange(len(self.words))
        made = np.zeros(len(own), bool)
        due = self.kept["due"][self.words].copy()
        while len(left):
            found = np.searchsorted(code, left * (far + 1) + target)
            there = found < self.end[left]
            left, found = left[there], found[there]
            made[found] = True
            due[left] = upto[found] + self.uses
            target = np.minimum(due[left], far)
        self.left = due - np.add.reduceat(own, self.first)
        last = np.maximum.accumulate(np.where(made, np.arange(len(own)), -1))
        last[last < self.first[self.group]] = -1
        self.new = self.at[made]  # tokens whose counts make a table
        number = np.cumsum(made) - 1
        self.table = np.empty(len(own), np.int64)
        self.table[self.at] = np.where(last >= 0, number[last], -1)
        self.last = last[self.end - 1], number

    def see(self, b: Block, weights: np.ndarray) -> np.ndarray:
        """The weights from which each token's table was made."""
        self.weights = weights[:, self.new].T
        self.cut, self.high = alias_rows(self.weights)
        self.fresh = self.table >= 0
        seen = self.stale.copy()
        seen[:, self.fresh] = self.weights.T[:, self.table[self.fresh]]
        return seen

    def draw(self, b: Block, u1: np.ndarray, u2: np.ndarray) -> np.ndarray:
        slot = np.minimum((u1 * self.k).astype(np.int64), self.k - 1)
        cut, high = self.kept["cut"][b.w, slot], self.kept["high"][b.w, slot].astype(np.int64)
        of = self.table[self.fresh], slot[self.fresh]
        cut[self.fresh], high[self.fresh] = self.cut[of], self.high[of]
        return np.where(u2 < cut, slot, high)

    def keep(self) -> None:
        last, number = self.last
        got = last >= 0
        words, rows = self.words[got], number[last[got]]
        for name, made in (("stale", self.weights), ("cut", self.cut), ("high", self.high)):
            self.kept[name][words] = made[rows]
        self.kept["due"][self.words] = self.left


class StaleAlias(Sampler):
    def __init__(self, c, kept=None, refresh: int | None = None, mh_steps: int = 2, delay: bool = False):
        super().__init__(c)
        self.steps, self.draws = mh_steps, 4 * mh_steps
        self.tables = Tables(c, kept, NEVER if delay else refresh or c.p.k)

    def begin(self, b):
        self.tables.begin(b)
        self.units = np.full(len(b.i), self.steps)

    def draw(self, b):
        c, row = self.c, b.row
        word = (b.cw + c.beta) / (b.ck + c.bar)
        rest, exact = self.alpha * word, b.cd * word
        self.tables.renewed(self.units)
        stale = self.tables.see(b, rest)
        upto, total = np.cumsum(exact, 0), stale.sum(0)
        mass, p, g = upto[-1], exact + rest, exact + stale
        s, units = b.old, np.zeros(len(row), np.int64)
        for u in np.split(b.u, self.steps):
            own = u[0] * (mass + total) < mass
            y = np.where(own, pick_columns(upto, u[1] * mass), self.tables.draw(b, u[1], u[2]))
            units += ~own
            s = np.where(u[3] * (p[s, row] * g[y, row]) < p[y, row] * g[s, row], y, s)
        steady, self.units = bool((units == self.units).all()), units
        return s, steady

    def end(self, b):
        self.tables.keep()
        present = int((b.cd > 0).sum())
        self.c.reads += present
        self.c.random += present


class Cycle(Sampler):
    def __init__(self, c, order: np.ndarray, kept=None, m: int = 1, word_proposal: str = "normalised"):
        super().__init__(c)
        self.m, self.draws, self.plain = m, 6 * m, word_proposal == "counts"
        self.tables = Tables(c, kept, c.p.k)
        at = np.int32 if len(order) < 1 << 31 else np.int64
        self.place = np.empty(len(order), at)
        self.place[order] = np.arange(len(order), dtype=at)
        self.members = np.argsort(c.d, kind="stable").astype(at)
        self.size = np.bincount(c.d, minlength=len(c.docs))
        self.first = np.cumsum(self.size) - self.size
        self.flat = np.cumsum(c.alpha) / c.alpha.sum()

    def begin(self, b):
        self.tables.begin(b)
        self.tables.renewed(np.ones(len(b.i), np.int64))

    def draw(self, b):
        c, k, row = self.c, self.c.p.k, b.row
        h = b.cw + c.beta if self.plain else (b.cw + c.beta) / (b.ck + c.bar)
        p = (b.cd + self.alpha) * (b.cw + c.beta) / (b.ck + c.bar)
        q = b.cd + self.alpha
        q[b.old, row] += 1
        h = self.tables.see(b, h)
        first, size, s = self.first[b.d], self.size[b.d], b.old
        for u in np.split(b.u, self.m):
            peer = self.members[first + (u[1] * size).astype(np.int64)]
            own, place = c.z[peer], self.place[peer] - b.at
            before = (place >= 0) & (place < row)  # labels of the block so far; all others are as they are
            own = np.where(before, b.s[np.where(before, place, 0)], own)
            # whether the mixture takes the first part and what is drawn in it are independent numbers
            other = (u[1] * k).astype(np.int64) if c.p.symmetric else np.minimum(np.searchsorted(self.flat, u[1], side="right"), k - 1)
            y = np.where(u[0] * (size + c.p.alpha_sum) < size, own, other)
            s = np.where(u[2] * (p[s, row] * q[y, row]) < p[y, row] * q[s, row], y, s)
            y = self.tables.draw(b, u[3], u[4])
            s = np.where(u[5] * (p[s, row] * h[y, row]) < p[y, row] * h[s, row], y, s)
        return s, True

    def end(self, b):
        self.tables.keep()
        self.c.random += 2 * self.m * len(b.i)
