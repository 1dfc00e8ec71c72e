"""What one shard does with vectors in memory: mini-batches of windows, pairs and triples, in NumPy.

Losses are the mean of a step's logistic losses (or margins), before the step.
"""

from __future__ import annotations

import numpy as np

#: A row met more often than this in a mini-batch moves by the mean of its changes so many times.
STEPS = 12


def sigmoid(x: np.ndarray) -> np.ndarray:
    return 1.0 / (1.0 + np.exp(-np.clip(x, -30, 30)))


#: How often each row has been met in a mini-batch: zeros between calls, as long as the largest matrix so far.
_MET = np.zeros(0, np.int32)


def slowed(rows: np.ndarray, size: int, each: np.ndarray | None = None) -> np.ndarray | None:
    """What is left of the change of each row: STEPS over how often it is among ``rows`` (``each``: a row counts so often), 1 at most; None if all is."""
    global _MET
    if len(_MET) < size:
        _MET = np.zeros(size, np.int32)
    np.add.at(_MET, rows, np.ones(len(rows), np.int32) if each is None else each.astype(np.int32))
    times = _MET.take(rows)
    _MET[rows] = 0
    return np.minimum(1, STEPS / np.maximum(times, 1), dtype=np.float32) if len(times) and times.max() > STEPS else None


#: Places of the numbers of each row in a matrix laid flat, for matrices of at most PLACES numbers.
_PLACES, PLACES = np.zeros((0, 1), np.int64), 1 << 23


def _places(rows: np.ndarray, size: int, wide: int) -> np.ndarray:
    global _PLACES
    if size * wide <= PLACES:
        if _PLACES.shape[1] != wide or len(_PLACES) < size:
            _PLACES = np.arange(size * wide).reshape(size, wide)
        return _PLACES.take(rows, axis=0).reshape(-1)
    return ((rows * wide)[:, None] + np.arange(wide)).reshape(-1)


def add(m: np.ndarray, rows: np.ndarray, change: np.ndarray) -> None:
    """m[rows] += change with repeats, one row after the other: NumPy is quick at this for single numbers alone, so two of float32 go as one complex one."""
    if not m.flags.c_contiguous:
        np.add.at(m, rows, change)
        return
    flat = m.reshape(-1).view(np.complex64 if m.dtype == np.float32 and m.shape[1] % 2 == 0 else m.dtype)
    change = np.ascontiguousarray(change, m.dtype).reshape(-1).view(flat.dtype)
    np.add.at(flat, _places(rows, len(m), flat.size // max(len(m), 1)), change)


def scatter(m: np.ndarray, rows: np.ndarray, change: np.ndarray) -> None:
    """m[rows] += change with repeats.

    Changes of a mini-batch are worked out from one state; a row met more than STEPS times in it
    moves by the mean of its changes times STEPS, as one step after the other would have slowed it.
    """
    less = slowed(rows, len(m))
    add(m, rows, change if less is None else change * less[:, None])


def drawn(draw: np.random.Generator, pool: np.ndarray, shape: tuple[int, ...]) -> np.ndarray:
    """Words of the pool, each place alike: of a pool of 2^16 or a smaller power of two by 16 bits each, of which a draw costs a tenth."""
    if len(pool) > 1 << 16 or len(pool) & (len(pool) - 1) or not len(pool):
        return pool[draw.integers(0, len(pool), shape)]
    many = int(np.prod(shape))
    bits = draw.bit_generator.random_raw(-(-many // 4)).view(np.uint16)[:many]
    return pool.take(bits & (len(pool) - 1)).reshape(shape)


def logistic(x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """label - sigmoid(x) for a first entry of one and zeros behind it along the last axis, and the losses."""
    t = np.abs(x)
    np.exp(np.negative(t, out=t), out=t)
    loss = np.maximum(x, 0)
    loss[..., 0] -= x[..., 0]
    e = np.where(x > 0, x.dtype.type(1), t)
    t += 1
    e /= t
    np.negative(e, out=e)
    e[..., 0] += 1
    loss += np.log(t, out=t)
    return e, loss


def logistic_error(x: np.ndarray, off: np.ndarray | None = None) -> tuple[np.ndarray, float]:
    """label - sigmoid(x) for a first column of ones and zeros behind it, and the summed loss; ``off`` marks draws that do not count."""
    e, loss = logistic(x)
    if off is not None and off.any():
        e[:, 1:][off] = 0.0
        loss[:, 1:][off] = 0.0
    return e, float(loss.sum(dtype=np.float64))


def window_step(w: np.ndarray, o: np.ndarray, ctx: np.ndarray, has: np.ndarray | None, target: np.ndarray, noise: np.ndarray, rate: float, margin: float | None = None, share: str = "whole") -> float:
    """A mini-batch of the window objective: the mean of the neighbours predicts the word and not the drawn ones.

    With ``margin`` it ranks instead: the word must score so much more than each drawn word, or both are moved.
    share: each neighbour gets the error of the mean as it is ('whole', as the public implementations of the
    scheme do) or its exact part of the gradient, the error over the number of neighbours ('mean').
    has: which places of ctx hold a neighbour; None if all do.
    """
    of = np.ones(ctx.shape, w.dtype) if has is None else has.astype(w.dtype)
    n = np.maximum(of @ np.ones((ctx.shape[1], 1), w.dtype), 1)
    h = np.matmul((of / n)[:, None, :], w.take(ctx, axis=0))[:, 0]
    words = np.concatenate([target[:, None], noise], axis=1)
    v = o.take(words, axis=0)
    x = np.matmul(v, h[:, :, None])[:, :, 0]
    if margin is None:
        e, loss = logistic_error(x, noise == target[:, None])
    else:
        short = margin + x - x[:, :1]
        e = -(short > 0).astype(x.dtype)
        loss = float(np.maximum(short[:, 1:], 0).sum()) / noise.shape[1]
        e[:, 0] = -e[:, 1:].sum(axis=1)
        e /= noise.shape[1]
    e *= rate
    gh = np.matmul(e[:, None, :], v)[:, 0]
    if share != "whole":
        gh /= n
    less = slowed(words.ravel(), len(o))
    e = e if less is None else e * less.reshape(e.shape)
    add(o, words.ravel(), np.multiply(e[:, :, None], h[:, None, :], out=v))
    if has is None:
        scatter(w, ctx.ravel(), np.repeat(gh, ctx.shape[1], axis=0))
    else:
        at = np.flatnonzero(has)
        scatter(w, ctx.reshape(-1).take(at), gh.take(at // ctx.shape[1], axis=0))
    return loss


def skipgram_step(w: np.ndarray, o: np.ndarray, ctx: np.ndarray, has: np.ndarray | None, target: np.ndarray, noise: np.ndarray, rate: float) -> float:
    """A mini-batch of windows in which each neighbour by itself predicts the word and not the drawn ones.

    Every pair of a neighbour and the word has its label and all the draws of its window, which its pairs have in
    common: a window is then three small products of matrices. Rows are met as often as there are pairs with them.
    """
    words = np.concatenate([target[:, None], noise], axis=1)
    a, v = w.take(ctx, axis=0), o.take(words, axis=0)
    e, loss = logistic(np.matmul(a, v.transpose(0, 2, 1)))
    at, k = np.nonzero(noise == target[:, None])
    e[at, :, k + 1] = loss[at, :, k + 1] = 0.0
    each = np.full(len(ctx), ctx.shape[1])
    if has is not None:
        each = has.sum(axis=1)
        gone = ~has
        e[gone] = loss[gone] = 0.0
    lost = float(loss.sum(dtype=np.float64))
    e *= rate
    ga, gv = np.matmul(e, v), np.matmul(e.transpose(0, 2, 1), a)
    less = slowed(words.ravel(), len(o), np.repeat(each, words.shape[1]))
    add(o, words.ravel(), gv if less is None else gv * less.reshape(words.shape)[:, :, None])
    if has is None:
        scatter(w, ctx.ravel(), ga.reshape(-1, w.shape[1]))
    else:
        at = np.flatnonzero(has)
        scatter(w, ctx.reshape(-1).take(at), ga.reshape(-1, w.shape[1]).take(at, axis=0))
    return lost


def pair_step(w: np.ndarray, wt: np.ndarray, wr: np.ndarray, noise: np.ndarray, rate: float, other: np.ndarray | None = None) -> float:
    """A mini-batch of the pair objective; drawn words take the place of wr. Both ends are rows of ``w``, or wr's are rows of ``other``."""
    m = w if other is None else other
    words = np.concatenate([wr[:, None], noise], axis=1)
    a, v = w[wt], m[words]
    e, loss = logistic_error(np.einsum("bd,bkd->bk", a, v), (noise == wr[:, None]) | (noise == wt[:, None]))
    ga = np.einsum("bk,bkd->bd", e, v) * rate
    scatter(m, words.ravel(), ((e * rate)[:, :, None] * a[:, None, :]).reshape(-1, a.shape[1]).astype(m.dtype))
    scatter(w, wt, ga.astype(w.dtype))
    return loss


def translation_step(w: np.ndarray, head: np.ndarray, rel: np.ndarray, tail: np.ndarray, noise: np.ndarray, rate: float, margin: float) -> float:
    """A mini-batch of graph triples: head plus relation must be nearer to the tail than to a drawn word, by a margin."""
    aim = w[head] + w[rel]
    near, far = (aim - w[tail])[:, None, :], aim[:, None, :] - w[noise]
    short = margin + (near**2).sum(axis=2) - (far**2).sum(axis=2)
    on = (short > 0).astype(w.dtype) * (2 * rate / noise.shape[1])
    ga = (on[:, :, None] * (far - near)).sum(axis=1)
    rows = np.concatenate([head, rel, tail, noise.ravel()])
    change = np.concatenate([ga, ga, near[:, 0] * on.sum(axis=1)[:, None], (-on[:, :, None] * far).reshape(-1, w.shape[1])])
    scatter(w, rows, change.astype(w.dtype))
    return float(np.maximum(short, 0).sum()) / noise.shape[1]


def visits(pairs_: int, iters: int, passes: int, now: int) -> np.ndarray:
    """How often each pair of a slice is due in pass ``now``: ``iters`` times over all passes, as evenly as can be."""
    start = np.arange(pairs_) % passes
    return (iters * (now + 1) + start) // passes - (iters * now + start) // passes


class Shard:
    """Vectors that take steps as text comes in: documents in chunks, pairs between them as they are due.

    cfg: the training configuration. pool: words drawn by their share of the text, for negatives; even: words
    drawn evenly. targets: words of all the text that will come. mined: by source, an array of pairs or triples.
    """

    #: Words of a chunk; where chunks are cut follows from the documents alone.
    CHUNK = 1 << 15

    def __init__(self, w: np.ndarray, o: np.ndarray, cfg, pool: np.ndarray, even: np.ndarray, r: int, rounds: int, shard: int, targets: int, mined: dict[str, np.ndarray], rates: dict[str, float]) -> None:
        self.w, self.o, self.cfg, self.pool, self.even = w, o, cfg, pool, even
        self.r, self.rounds, self.targets, self.rates = r, rounds, max(targets, 1), rates
        self.draw, self.pair_draw = np.random.default_rng([cfg.seed, r, shard]), np.random.default_rng([cfg.seed + 2, r, shard])
        self.mined, self.place, self.due = {}, dict.fromkeys(mined, 0), dict.fromkeys(mined, 0.0)
        for n, p in mined.items():
            p = p[np.lexsort(p.T[::-1])]
            if cfg.until == "fixed_iters":
                p = np.repeat(p, visits(len(p), cfg.pair_iters, cfg.passes, r * cfg.passes // rounds), axis=0)
            self.mined[n] = p[np.random.default_rng([cfg.seed + 1, r, shard]).permutation(len(p))]
        self.seen = 0
        self.docs: list[np.ndarray] = []
        self.held = 0
        #: By source ('' is the text): steps and summed losses.
        self.steps, self.lost = dict.fromkeys(["", *mined], 0), dict.fromkeys(["", *mined], 0.0)

    def scale(self) -> float:
        """What is left of the first rates."""
        done = (self.r + min(self.seen / self.targets, 1.0)) / self.rounds
        return max(1 - done, 1e-4) if self.cfg.decay == "linear" else 1.0

    def take(self, ids: np.ndarray) -> None:
        """One document, as ids of words that have a vector."""
        self.docs.append(ids)
        self.held += len(ids)
        if self.held >= self.CHUNK:
            self.flush()

    def flush(self) -> None:
        if not self.docs:
            return
        ids = np.concatenate(self.docs)
        lengths = [len(d) for d in self.docs]
        self.docs, self.held = [], 0
        cfg, n = self.cfg, len(ids)
        margin = cfg.margin if cfg.arch == "ranking" else None
        # A mini-batch takes words far apart in the chunk, whose windows do not overlap: their changes barely depend on each other.
        wide = 2 * cfg.window
        places = np.arange(0, n, 2) if cfg.arch == "typed" else np.arange(n)
        size = cfg.batch if cfg.arch == "typed" else max(1, min(cfg.batch, n // (wide + 1)))
        steps = -(-len(places) // size)
        # Documents are parted by a window of -1, so that places before and behind a word hold its neighbours and no other's.
        place = np.arange(n) + np.repeat(np.arange(1, len(lengths) + 1), lengths) * cfg.window
        parted = np.full(n + (len(lengths) + 1) * cfg.window, -1, np.int64)
        parted[place] = ids
        around = np.lib.stride_tricks.sliding_window_view(parted, wide + 1)
        for step in range(steps):
            here = places[step::steps]
            rate = cfg.base_rate * self.scale()
            noise = drawn(self.draw, self.pool, (len(here), cfg.negatives))
            if cfg.arch == "typed":
                made, taken = 2 * len(here), len(here)
                loss = window_step(self.w, self.o, ids[here][:, None], None, ids[here + 1], noise, rate, margin, cfg.share)
            else:
                near, target, has, made = around[place[here] - cfg.window], ids[here], None, len(here)
                ctx = np.concatenate([near[:, : cfg.window], near[:, cfg.window + 1 :]], axis=1)
                if ctx.min() < 0:
                    has = ctx >= 0
                    ctx = np.maximum(ctx, 0)
                if cfg.arch == "skipgram":
                    loss, taken = skipgram_step(self.w, self.o, ctx, has, target, noise, rate), ctx.size if has is None else int(has.sum())
                else:
                    loss, taken = window_step(self.w, self.o, ctx, has, target, noise, rate, margin, cfg.share), made
            self.lost[""] += loss
            self.steps[""] += taken
            self.seen += made
            for s in self.rates:
                if cfg.until == "fixed_iters":
                    self.visit(s, len(self.mined[s]) * min(self.seen, self.targets) // self.targets)
                    continue
                self.due[s] += cfg.ratios[s] * made
                due, self.due[s] = int(self.due[s]), self.due[s] % 1
                if due and len(self.mined[s]):
                    self.pairs(s, due)

    def visit(self, source: str, upto: int) -> None:
        while self.place[source] < upto:
            self.pairs(source, min(self.cfg.batch, upto - self.place[source]))

    def pairs(self, source: str, many: int) -> None:
        all_, cfg = self.mined[source], self.cfg
        p = all_[(self.place[source] + np.arange(many)) % len(all_)]  # the source begins again until the text ends
        self.place[source] += many
        words = self.even if cfg.pair_noise == "uniform" else self.pool
        noise = drawn(self.pair_draw, words, (many, cfg.negatives))
        rate = self.rates[source] * self.scale()
        if p.shape[1] == 3:
            self.lost[source] += translation_step(self.w, *p.T, noise, rate, cfg.margin)
        else:
            self.lost[source] += pair_step(self.w, p[:, 0], p[:, 1], noise, rate, self.o if cfg.tie == "in_out" else None)
        self.steps[source] += many

    def finish(self) -> None:
        self.flush()
        if self.cfg.until == "fixed_iters":
            for s in self.rates:  # where the shard has little text or none
                self.visit(s, len(self.mined[s]))
