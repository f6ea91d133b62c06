"""The samplers that update counts with every token, and their partitioned form.

They are sequential by nature.  mode 'exact' runs the whole corpus as one ordered
group in one task, which holds the counts (and tables) of one side and a slab of the other.  mode 'partitioned' runs each slice
of documents (or words) on a copy of the word (or document) counts and merges the changes after
each sweep; that is the usual approximation and not the same law.  Within a slice
tokens are worked out in blocks (`blocks.py`), with the labels of token by token.

All kernels count the topics they read and the random accesses to count rows they
make, so that the access analysis can be checked against what was done.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from topicforge.functions.tables import AliasTable, SumTree
from topicforge.params import LdaParams
from topicforge.plans.lineage import cut
from topicforge.samplers import blocks
from topicforge.samplers.two_phase import whole_groups

OUT = "doc long, pos int, word int, wpos long, z int, prop array<int>"


def _add(counts: np.ndarray, row: np.ndarray, topic: np.ndarray, by: float) -> None:
    """Adds to cells of contiguous rows of counts, to each as often as it is named."""
    np.add.at(counts.reshape(-1), row.astype(np.int64) * counts.shape[1] + topic, by)


class Corpus:
    """Counts of a slice of tokens, updated in place; a base brings those that other slices or slabs share."""

    def __init__(self, doc, pos, word, z, params: LdaParams, v: int, cw_base=None, ck_base=None, cd_base=None):
        self.p, self.v = params, v
        self.docs, self.d = np.unique(doc, return_inverse=True)
        self.words, self.w = np.unique(word, return_inverse=True)
        self.d, self.w = self.d.astype(np.int32), self.w.astype(np.int32)
        self.doc, self.pos, self.z = doc, pos, z.copy()
        k = params.k
        self.cd = np.zeros((len(self.docs), k)) if cd_base is None else cd_base.copy()
        self.cw = np.zeros((len(self.words), k)) if cw_base is None else cw_base.copy()
        self.ck = np.zeros(k) if ck_base is None else ck_base.copy()
        if cd_base is None:
            _add(self.cd, self.d, self.z, 1.0)
        if cw_base is None:
            _add(self.cw, self.w, self.z, 1.0)
        if ck_base is None:
            self.ck += np.bincount(self.z, minlength=k)
        self.alpha, self.beta = np.array(params.alpha_vector), params.beta
        self.bar = v * params.beta
        self.reads = self.random = 0

    def take(self, i: int) -> tuple[int, int, int]:
        d, w, t = self.d[i], self.w[i], self.z[i]
        self.cd[d, t] -= 1
        self.cw[w, t] -= 1
        self.ck[t] -= 1
        return d, w, t

    def put(self, i: int, t: int) -> None:
        self.z[i] = t
        self.cd[self.d[i], t] += 1
        self.cw[self.w[i], t] += 1
        self.ck[t] += 1


#: Up to so many topics samplers that keep nothing but counts go by blocks; with more of them token by token is faster.
BLOCKED_TOPICS = 64


def sweep_collapsed(c: Corpus, rng: np.random.Generator, order: np.ndarray, **_) -> None:
    """The full conditional, all topics, own token left out."""
    if c.p.k <= BLOCKED_TOPICS:
        return blocks.work_through(c, rng, order, blocks.Collapsed(c))
    for i in order:
        d, w, _t = c.take(i)
        p = (c.cd[d] + c.alpha) * (c.cw[w] + c.beta) / (c.ck + c.bar)
        c.reads += len(p)
        upto = np.cumsum(p)
        c.put(i, int(min(np.searchsorted(upto, rng.random() * upto[-1], side="right"), len(p) - 1)))


def _pick(topics: np.ndarray, weights: np.ndarray, rest: float) -> int:
    upto = np.cumsum(weights)
    return int(topics[min(np.searchsorted(upto, rest, side="right"), len(topics) - 1)])


def sweep_bucket(c: Corpus, rng: np.random.Generator, order: np.ndarray, **_) -> None:
    """Three sums, of which two range over topics that are present."""
    if c.p.k <= BLOCKED_TOPICS:
        return blocks.work_through(c, rng, order, blocks.Bucket(c))
    for i in order:
        d, w, _t = c.take(i)
        under = c.ck + c.bar
        in_word, in_doc = np.flatnonzero(c.cw[w] > 0), np.flatnonzero(c.cd[d] > 0)
        q = c.cw[w, in_word] * (c.cd[d, in_word] + c.alpha[in_word]) / under[in_word]
        r = c.beta * c.cd[d, in_doc] / under[in_doc]
        smooth = c.alpha * c.beta / under
        mass = (q.sum(), r.sum(), smooth.sum())
        u = rng.random() * sum(mass)
        c.reads += len(in_word) + len(in_doc)
        c.random += len(in_word) + len(in_doc)
        if u < mass[0]:
            t = _pick(in_word, q, u)
        elif u < mass[0] + mass[1]:
            t = _pick(in_doc, r, u - mass[0])
        else:
            t = _pick(np.arange(len(smooth)), smooth, u - mass[0] - mass[1])
        c.put(i, t)


def sweep_stale_alias(c: Corpus, rng: np.random.Generator, order: np.ndarray, refresh: int | None = None, mh_steps: int = 2, delay: bool = False, kept: dict | None = None, **_) -> None:
    """First term exact over the document's topics; second by a stale alias table, made right by a chain.

    A table is made anew once it was drawn from `refresh` times (k, if not told).
    """
    blocks.work_through(c, rng, order, blocks.StaleAlias(c, kept, refresh, mh_steps, delay))


def sweep_tree(c: Corpus, rng: np.random.Generator, order: np.ndarray, **_) -> None:
    """Word order; second term exact by a sum tree of which a label change touches two leaves."""
    if c.p.k <= BLOCKED_TOPICS:
        return blocks.work_through(c, rng, order, blocks.Tree(c))
    last, tree = -1, None
    leaf = lambda w, k: c.alpha[k] * (c.cw[w, k] + c.beta) / (c.ck[k] + c.bar)
    for i in order:
        d, w, t = c.take(i)
        if w != last:
            tree, last = SumTree(c.alpha * (c.cw[w] + c.beta) / (c.ck + c.bar)), w
        else:
            tree.update(t, leaf(w, t))
        in_doc = np.flatnonzero(c.cd[d] > 0)
        exact = c.cd[d, in_doc] * (c.cw[w, in_doc] + c.beta) / (c.ck[in_doc] + c.bar)
        mass = exact.sum()
        c.reads += len(in_doc)
        c.random += len(in_doc)
        if rng.random() * (mass + tree.total) < mass:
            y = _pick(in_doc, exact, rng.random() * mass)
        else:
            y = tree.draw(rng.random())
        c.put(i, y)
        tree.update(y, leaf(w, y))


def sweep_cycle(
    c: Corpus, rng: np.random.Generator, order: np.ndarray, m: int = 1, word_delay: int | None = None, doc_delay: bool = False, word_proposal: str = "normalised", kept: dict | None = None, **_
) -> None:
    """Alternates a proposal from the document's labels and one from the word's, each accepted against the target.

    word_delay: word counts are frozen for so many documents, None: instant.
    doc_delay: document counts are frozen for the sweep too, and with them the labels
    from which a document proposes.  word_proposal: 'counts' leaves the totals out of
    the word's proposal.
    """
    if not (word_delay or doc_delay):
        return blocks.work_through(c, rng, order, blocks.Cycle(c, order, kept, m, word_proposal))
    k = c.p.k
    members: dict[int, np.ndarray] = {}
    for n, where in enumerate(np.split(np.argsort(c.d, kind="stable"), np.cumsum(np.bincount(c.d))[:-1])):
        members[n] = where
    frozen_cw, frozen_ck, frozen_cd, frozen_z = c.cw.copy(), c.ck.copy(), c.cd.copy(), c.z.copy()
    tables: dict[int, tuple[AliasTable, np.ndarray]] = {}
    done, last_doc = 0, -1
    uses: dict[int, int] = {}
    for i in order:
        d, w = c.d[i], c.w[i]
        if d != last_doc:
            last_doc, done = d, done + 1
            if word_delay and done % word_delay == 0:
                frozen_cw, frozen_ck = c.cw.copy(), c.ck.copy()
                tables.clear()
        t0 = int(c.z[i])
        if not word_delay:
            c.take(i)
            cw, ck = c.cw, c.ck
        else:
            cw, ck = frozen_cw, frozen_ck
        cd = frozen_cd if doc_delay else c.cd
        uses[w] = uses.get(w, 0) + 1
        if w not in tables or (not word_delay and uses[w] % k == 0):
            h = cw[w] + c.beta if word_proposal == "counts" else (cw[w] + c.beta) / (ck + c.bar)
            tables[w] = (AliasTable(h), h.copy())
        table, h = tables[w]
        p = lambda x: (cd[d, x] + c.alpha[x]) * (cw[w, x] + c.beta) / (ck[x] + c.bar)  # noqa: B023, E731
        s = t0
        where = members[d]
        c.random += 2 * m
        for _step in range(m):
            if rng.random() * (len(where) + c.p.alpha_sum) < len(where):
                y = int((frozen_z if doc_delay else c.z)[where[int(rng.random() * len(where))]])
            else:
                y = int(rng.random() * k) if c.p.symmetric else _pick(np.arange(k), c.alpha, rng.random() * c.p.alpha_sum)
            q = lambda x: cd[d, x] + (x == t0) * (not word_delay) + c.alpha[x]  # noqa: B023, E731
            if rng.random() < p(y) * q(s) / (p(s) * q(y)):
                s = y
            y = int(table.draw(np.array([rng.random()]), np.array([rng.random()]))[0])
            if rng.random() < p(y) * h[s] / (p(s) * h[y]):
                s = y
        if word_delay:
            c.take(i)
        c.put(i, s)


def _row_draws(weights: np.ndarray) -> np.ndarray:
    """Cumulative shares of each row, row r in (r, r + 1]: one sorted array for draws from any row."""
    upto = np.cumsum(weights, 1)
    return (upto / upto[:, -1:] + np.arange(len(weights))[:, None]).reshape(-1)


def sweep_cycle_lanes(
    c: Corpus, rng: np.random.Generator, order: np.ndarray, m: int = 1, word_delay: int = 300, doc_delay: bool = False, word_proposal: str = "normalised", **_
) -> None:
    """`sweep_cycle` with word counts frozen for `word_delay` documents, and these documents side by side.

    Between two refreshes documents don't touch each other, so their n-th tokens are
    sampled together, each against its own document's counts of that moment; where few
    documents go on, one document after the other.  Document counts that are frozen, too,
    leave nothing to wait for: then all tokens are sampled together.  Numbers are drawn in
    one order, and labels are the same, however tokens are put together.
    """
    k, bar = c.p.k, c.bar
    by_doc = order[np.argsort(c.d[order], kind="stable")]
    sizes = np.bincount(c.d, minlength=len(c.docs))
    first = np.cumsum(sizes) - sizes
    frozen_cd = c.cd.copy() if doc_delay else None
    flat_alpha = np.cumsum(c.alpha) / c.alpha.sum()
    for block in range(0, len(sizes), min(word_delay, len(sizes))):
        docs = np.arange(block, min(block + word_delay, len(sizes)))
        base = first[docs[0]]
        tokens = by_doc[base : first[docs[-1]] + sizes[docs[-1]]]
        # a block works on its own words, documents and labels only: its cost does not follow the size of the corpus
        words, place = np.unique(c.w[tokens], return_inverse=True)
        cw, ck = c.cw[words], c.ck + bar
        before = c.z[tokens]
        h = cw + c.beta if word_proposal == "counts" else (cw + c.beta) / ck
        draws = _row_draws(h)
        cw += c.beta
        docs = docs[np.argsort(-sizes[docs], kind="stable")]
        start, size = first[docs] - base, sizes[docs]
        z = before.copy()
        for lanes in _lane_runs(size, m):
            u = rng.random(lanes.numbers)
            row, at = place[start[lanes.lane] + lanes.n], []
            many = size[lanes.lane]
            for step in range(m):
                v = lambda kind: u[lanes.first + (6 * step + kind) * lanes.live]  # noqa: B023, E731
                other = np.minimum(np.searchsorted(flat_alpha, v(1), side="right"), k - 1)
                member = np.where(v(2) * (many + c.p.alpha_sum) < many, start[lanes.lane] + (v(0) * many).astype(np.int64), -1)  # -1: the other topic
                y = np.clip(np.searchsorted(draws, row + v(4), side="right") - row * k, 0, k - 1)
                at.append((member, other, v(3), y, v(5)))
            token = start[lanes.lane] + lanes.n
            if doc_delay:
                z[token] = _lanes_together(c, docs[lanes.lane], row, z[token], before, at, frozen_cd, cw, ck, h)
            elif lanes.few:
                _lane_by_lane(c, lanes, docs, row, token, z, at, cw, ck, h)
            else:
                ends = np.cumsum(lanes.lives)
                for a, b in zip((ends - lanes.lives).tolist(), ends.tolist(), strict=True):
                    d, t0 = docs[lanes.lane[a:b]], z[token[a:b]]
                    s = _lanes_together(c, d, row[a:b], t0, z, [tuple(x[a:b] for x in y) for y in at], c.cd, cw, ck, h)
                    cd = c.cd.reshape(-1)
                    cd[d * k + t0] -= 1  # one token a document: no cell twice
                    cd[d * k + s] += 1
                    z[token[a:b]] = s
            c.random += 2 * m * len(token)
        if doc_delay:
            _add(c.cd, c.d[tokens], before, -1.0)
            _add(c.cd, c.d[tokens], z, 1.0)
        c.z[tokens] = z
        moved = np.flatnonzero(z != before)
        _add(c.cw, words[place[moved]], before[moved], -1.0)
        _add(c.cw, words[place[moved]], z[moved], 1.0)
        c.ck += np.bincount(z, minlength=k) - np.bincount(before, minlength=k)


#: Documents from which on they are sampled side by side, and numbers that are drawn at once.
FEW_LANES, LANE_NUMBERS = 64, 1 << 18


class _Lanes:
    """The tokens first to end of documents in order of size: which document and token, and where their numbers lie: for the first token
    six rows a proposal, each with a number for every document that has that token, then for the second.
    """

    def __init__(self, size: np.ndarray, lives: np.ndarray, begin: int, few: bool, m: int):
        self.few, self.lives, self.numbers = few, lives, int(6 * m * lives.sum())
        ahead = np.cumsum(lives) - lives
        self.lane = np.arange(int(lives.sum())) - np.repeat(ahead, lives)
        self.n = np.repeat(np.arange(begin, begin + len(lives)), lives)
        self.live = np.repeat(lives, lives)
        self.first = np.repeat(6 * m * ahead, lives) + self.lane


def _lane_runs(size: np.ndarray, m: int):
    if not len(size) or not size[0]:
        return
    lives = np.searchsorted(-size, -np.arange(int(size[0])), side="left")
    upto = np.cumsum(lives)
    switch = int(np.searchsorted(-lives, -FEW_LANES, side="right"))  # from there on fewer documents go on
    at = 0
    while at < len(lives):
        end = int(np.searchsorted(upto, (upto[at - 1] if at else 0) + LANE_NUMBERS // (6 * m), side="right"))
        end = min(max(end, at + 1), switch if at < switch else len(lives))
        yield _Lanes(size, lives[at:end], at, at >= switch, m)
        at = end


def _lanes_together(c: Corpus, d, row, s, z, at: list[tuple], cd, cw, ck, h) -> np.ndarray:
    k, cells, (cd, cw, h) = c.p.k, row * c.p.k, (x.reshape(-1) for x in (cd, cw, h))
    own = d * k
    q = lambda x: cd.take(own + x) + c.alpha.take(x)
    p = lambda x, q: q * cw.take(cells + x) / ck.take(x)
    for member, other, u, y, u_word in at:
        to = np.where(member < 0, other, z.take(member))
        qs, qt = q(s), q(to)
        s = np.where(u * p(s, qs) * qt < p(to, qt) * qs, to, s)
        s = np.where(u_word * p(s, q(s)) * h.take(cells + y) < p(y, q(y)) * h.take(cells + s), y, s)
    return s


def _lane_by_lane(c: Corpus, lanes: _Lanes, docs, row, token, z, at: list[tuple], cw, ck, h) -> None:
    """Few documents, one after the other, token by token: less work than arrays of a few numbers."""
    k, alpha, ck = c.p.k, c.alpha.tolist(), ck.tolist()
    cw, h, labels = (memoryview(np.ascontiguousarray(x).reshape(-1)) for x in (cw, h, z))  # labels change z
    by = np.argsort(lanes.lane, kind="stable")
    ends = np.cumsum(np.bincount(lanes.lane))
    columns = [x[by].tolist() for x in (token, row * k)]
    steps = [[x[by].tolist() for x in y] for y in at]
    for lane, (a, b) in enumerate(zip([0, *ends[:-1].tolist()], ends.tolist(), strict=True)):
        cd = c.cd[docs[lane]].tolist()
        for j in range(a, b):
            i, r = columns[0][j], columns[1][j]
            t0 = s = labels[i]
            for member, other, u, y, u_word in steps:
                to = member[j]
                to = other[j] if to < 0 else labels[to]
                if to != s:
                    qs, qt = cd[s] + alpha[s], cd[to] + alpha[to]
                    if u[j] * (qs * cw[r + s] / ck[s]) * qt < qt * cw[r + to] / ck[to] * qs:
                        s = to
                to = y[j]
                if to != s:
                    qs, qt = cd[s] + alpha[s], cd[to] + alpha[to]
                    if u_word[j] * (qs * cw[r + s] / ck[s]) * h[r + to] < qt * cw[r + to] / ck[to] * h[r + s]:
                        s = to
            if s != t0:
                cd[t0] -= 1
                cd[s] += 1
                labels[i] = s
        c.cd[docs[lane]] = cd


SWEEPS = {
    "collapsed_gibbs": (sweep_collapsed, "doc"), "bucket_gibbs": (sweep_bucket, "doc"), "stale_alias": (sweep_stale_alias, "doc"),
    "tree_gibbs": (sweep_tree, "word"), "cycle_mh": (sweep_cycle, "doc"), "cycle_lanes": (sweep_cycle_lanes, "doc"),
}
#: Samplers that keep alias tables of words from document to document beside the counts.
TABLED = {sweep_stale_alias, sweep_cycle}
#: The ladder from the main baseline to the delayed-count sampler; the last step is the sampler itself.
LADDER = {
    "a": {"word_delay": 300}, "b": {"word_delay": 1 << 60}, "c": {"word_delay": 1 << 60, "doc_delay": True},
    "d": {"word_delay": 1 << 60, "doc_delay": True, "word_proposal": "counts"},
}


def visit_order(c: Corpus, by: str) -> np.ndarray:
    return np.lexsort((c.pos, c.doc)) if by == "doc" else np.lexsort((c.pos, c.doc, c.w))


def run_sampler(state: DataFrame, name: str, params: LdaParams, v: int, sweeps: int = 1, mode: str = "exact", slices: int = 4, **options) -> DataFrame:
    """`sweeps` sweeps of a sampler over a state; the same columns come back."""
    kernel, by = SWEEPS[name]
    if mode not in ("exact", "partitioned"):
        raise ValueError("mode must be exact or partitioned")
    if mode == "exact" and not _streamed(kernel, options):
        return _exact(state, kernel, by, params, v, sweeps, options)
    for n in range(sweeps):
        counts = cut(state.groupBy("word" if by == "doc" else "doc", "z").agg(F.count(F.lit(1)).alias("n")))
        seed = [params.seed, 7, n] if mode == "exact" else [params.seed, 8, n]
        state = cut(_sliced(state, counts, kernel, by, params, v, 1 if mode == "exact" else slices, seed, options))
    return state


def _streamed(kernel, options: dict) -> bool:
    """Whether a sampler goes over a slice in slabs: all do, but for the cycle with word or document counts that are frozen for a while."""
    return kernel is not sweep_cycle or not (options.get("word_delay") or options.get("doc_delay"))


class _Rows:
    """Counts that come sorted by key, as rows of topics; it grows in place."""

    def __init__(self, k: int):
        self.names, self.cells, self.n = np.zeros(0, np.int64), np.zeros((0, k), np.int32), 0

    def add(self, key: np.ndarray, z: np.ndarray, n: np.ndarray) -> None:
        opens = np.append(True, key[1:] != key[:-1])
        opens[0] = not self.n or self.names[self.n - 1] != key[0]  # a key may go on in the next batch
        row = self.n - 1 + np.cumsum(opens)
        end = int(row[-1]) + 1
        if end > len(self.names):
            self._size(end + end // 4)
        self.names[row] = key
        self.cells[row, z] = n
        self.n = end

    def _size(self, rows: int) -> None:
        self.names.resize(rows, refcheck=False)
        self.cells.resize((rows, self.cells.shape[1]), refcheck=False)

    def done(self) -> tuple[np.ndarray, np.ndarray]:
        self._size(self.n)
        return self.names, self.cells


def _table(c: Corpus, word: np.ndarray, wpos: np.ndarray) -> pa.Table:
    empty = pa.ListArray.from_arrays(pa.array(np.zeros(len(c.z) + 1, np.int32)), pa.array([], pa.int32()))
    columns = [pa.array(c.doc), pa.array(c.pos.astype(np.int32)), pa.array(word.astype(np.int32)), pa.array(wpos), pa.array(c.z.astype(np.int32)), empty]
    return pa.Table.from_arrays(columns, ["doc", "pos", "word", "wpos", "z", "prop"])


def _exact(state: DataFrame, kernel, by: str, params: LdaParams, v: int, sweeps: int, options: dict) -> DataFrame:
    def run(table: pa.Table) -> pa.Table:
        col = {x: table[x].to_numpy() for x in ("doc", "pos", "word", "wpos", "z")}
        c = Corpus(col["doc"], col["pos"], col["word"], col["z"].astype(np.int64), params, v)
        order = visit_order(c, by)
        rng = np.random.default_rng([params.seed, 7])
        for _ in range(sweeps):
            kernel(c, rng, order, **options)
        return _table(c, col["word"], col["wpos"])

    return state.withColumn("_all", F.lit(0)).groupBy("_all").applyInArrow(run, OUT)


#: Word counts that are frozen for so many documents or more are frozen for the sweep.
STILL = 1 << 40


def _whole_blocks(tables: Iterator[pa.Table], docs: int) -> Iterator[pa.Table]:
    """Tables of whole documents, put together so that each but the last holds a multiple of `docs` documents."""
    rest = None
    for part in tables:
        part = part if rest is None else pa.concat_tables([rest, part])
        doc = part["doc"].to_numpy()
        first = np.flatnonzero(np.append(True, doc[1:] != doc[:-1]))
        over = len(first) % docs
        end = int(first[len(first) - over]) if over else len(part)
        if end:
            yield part.slice(0, end)
        rest = part.slice(end) if over else None
    if rest is not None:
        yield rest


def _sliced(state: DataFrame, counts: DataFrame, kernel, by: str, params: LdaParams, v: int, slices: int, seed: list[int], options: dict) -> DataFrame:
    """Every slice of documents with the counts of its own words (all slices together), one slice a task, no broadcast; or of words with those of its documents.

    One slice of everything is the exact form.  Rows come sorted, counts before
    tokens and tokens by document (word), so that a task holds the counts and one slab.
    """
    other = "word" if by == "doc" else "doc"
    tokens = state.withColumn("slice", F.pmod(F.xxhash64(by), F.lit(slices)).cast("int") if slices > 1 else F.lit(0))
    need = counts.withColumn("slice", F.lit(0)) if slices == 1 else tokens.select("slice", other).distinct().join(counts, other)
    zero = F.lit(0).cast("long")
    key = {by: F.lit(0).cast(dict(state.dtypes)[by]).alias(by), other: F.col(other)}
    base = need.select("slice", F.lit(False).alias("own"), key["doc"], F.lit(0).alias("pos"), key["word"], zero.alias("wpos"), "z", "n")
    rows = tokens.select("slice", F.lit(True).alias("own"), "doc", "pos", "word", "wpos", "z", zero.alias("n")).unionByName(base)
    totals = np.zeros(params.k)
    for r in counts.groupBy("z").agg(F.sum("n").alias("n")).collect():
        totals[r["z"]] = r["n"]

    def run(batches):
        held = [b for b in batches if len(b)]
        if not held:
            return
        whole = pa.Table.from_batches(held)
        own = whole["own"].to_numpy()
        col = {x: whole[x].to_numpy()[own] for x in ("doc", "pos", "word", "wpos", "z")}
        names = np.unique(col["word"])
        cw = np.zeros((len(names), params.k))
        cw[np.searchsorted(names, whole["word"].to_numpy()[~own]), whole["z"].to_numpy()[~own]] = whole["n"].to_numpy()[~own]
        c = Corpus(col["doc"], col["pos"], col["word"], col["z"].astype(np.int64), params, v, cw, totals)
        kernel(c, np.random.default_rng([*seed, int(whole["slice"][0].as_py())]), visit_order(c, by), **options)
        yield from _table(c, col["word"], col["wpos"]).to_batches()

    def streamed(batches):
        base, at = _Rows(params.k), []

        def tokens():
            for b in batches:
                n = len(b) - b["own"].true_count
                if n:
                    base.add(*(b[x].slice(0, n).to_numpy() for x in (other, "z", "n")))
                if n < len(b):
                    at or at.append(int(b["slice"][0].as_py()))
                    yield b.slice(n)

        # blocks of documents whose word counts are frozen together are not cut by slabs; if all are, the counts stay as they came
        delay = options.get("word_delay", 300) if kernel is sweep_cycle_lanes else 1
        still = delay >= STILL
        names = shared = rng = kept = None
        ck = totals.copy()
        for part in _whole_blocks(whole_groups(tokens(), by), 1 if still else delay):
            if names is None:  # all counts are in
                names, shared = base.done()
                rng = np.random.default_rng([*seed, at[0]])
                kept = blocks.Tables.empty(len(names), params.k) if kernel in TABLED else None
            col = {x: part[x].to_numpy() for x in ("doc", "pos", "word", "wpos", "z")}
            mine = np.searchsorted(names, np.unique(col[other]))
            bring = {"cw_base" if by == "doc" else "cd_base": shared[mine].astype(float)}
            c = Corpus(col["doc"], col["pos"], col["word"], col["z"].astype(np.int64), params, v, ck_base=ck, **bring)
            more = {"kept": {x: y[mine] for x, y in kept.items()}} if kept else {}
            kernel(c, rng, visit_order(c, by), **options, **more)
            if not still:
                shared[mine], ck = (c.cw if by == "doc" else c.cd), c.ck
            for x, y in more.get("kept", {}).items():
                kept[x][mine] = y
            yield from _table(c, col["word"], col["wpos"]).to_batches(max_chunksize=50_000)

    order = ["own", "doc", "pos", "word"] if by == "doc" else ["own", "word", "doc", "pos"]
    dealt = rows.repartitionById(slices, "slice")
    if _streamed(kernel, options):
        return dealt.sortWithinPartitions(*order).mapInArrow(streamed, OUT)
    return dealt.mapInArrow(run, OUT)


def counters(doc, pos, word, z, name: str, params: LdaParams, v: int, **options) -> dict[str, float]:
    """Reads and random accesses a token of one sweep of a sampler over these tokens."""
    kernel, by = SWEEPS[name]
    c = Corpus(np.asarray(doc), np.asarray(pos), np.asarray(word), np.asarray(z, np.int64), params, v)
    kernel(c, np.random.default_rng(params.seed), visit_order(c, by), **options)
    n = len(c.z)
    return {"sequential": c.reads / n, "random": c.random / n}


def tune_m(state: DataFrame, params: LdaParams, v: int, choices: tuple[int, ...] = (4, 8, 16), sweeps: int = 5, **run) -> tuple[int, dict[int, float]]:
    """The number of proposals with which the main baseline gets furthest in so many sweeps; `run`: how, as in `run_sampler`."""
    from topicforge.measures import log_joint

    got = {m: log_joint(run_sampler(state, run.get("name", "cycle_mh"), params, v, sweeps, m=m, **{x: y for x, y in run.items() if x != "name"}), params, v) for m in choices}
    return max(got, key=got.get), got
