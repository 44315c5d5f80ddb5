"""A small causal self-attention language model over subword ids, trained and run in numpy.

One layer of self-attention over a context of `CONTEXT` ids with learned biases by distance. The output is a distribution
over ids in two steps, both from the layer's state: the class of the next id, then the id within its class; there are
about as many classes as ids in a class. Ids that the training texts lack share one class, evenly. Frequent ids have an
input row of their own; the others share rows by hash.

For scoring, windows overlap: each holds the `STRIDE` ids it scores and `CONTEXT - STRIDE` ids before them, so every id is
scored once with at least that much context (less only where the text begins). Training windows don't overlap: each id is
predicted once, from all ids before it in its window.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from dataclasses import dataclass, field

import numpy as np

CONTEXT, STRIDE = 48, 32
#: Windows of a training step, of a scoring step, and of a step of the attention layer.
BATCH, SCORED, LAYER = 160, 480, 80
WIDTH, HEAD = 24, 16
OWN_ROWS, SHARED_ROWS = 3072, 1024
#: Classes have at most so many times the root of the number of ids; output weights stay within `MOST`, so that no sum of
#: 2 * HEAD + 1 of them overflows an exponential.
LARGEST, MOST = 1.0, 2.5
#: Logits of the attention within this need no shift by their maximum: neither exponentials nor their sums leave float32.
STEADY = 60.0
#: Groups of preceding ids (by remainder) that tell which ids are alike.
BEFORE = 61


def before_counts(ids: np.ndarray, lengths: np.ndarray, total: int, row: np.ndarray | None = None) -> np.ndarray:
    """How often each id follows each group of ids: (total * BEFORE). The first id of a text follows group 0. `row`: id -> its row, where only some have one."""
    group = np.empty(len(ids), np.int64)
    group[1:] = ids[:-1] % BEFORE
    group[(np.cumsum(lengths) - lengths)[lengths > 0]] = 0
    return np.bincount((ids if row is None else row[ids]) * BEFORE + group, minlength=total * BEFORE)


def alike(pairs: np.ndarray, groups: int, rounds: int = 12) -> np.ndarray:
    """A group for each row of counts by k-means on the roots of its shares."""
    x = np.sqrt(pairs / pairs.sum(1, keepdims=True))
    centre, far = x[[0]], np.full(len(x), np.inf)
    for _ in range(1, groups):  # each further centre is the row that is farthest from all
        far = np.minimum(far, ((x - centre[-1]) ** 2).sum(1))
        centre = np.concatenate([centre, x[[int(far.argmax())]]])
    near = np.zeros(len(x), np.int64)
    for _ in range(rounds):
        near = ((centre**2).sum(1) - 2 * x @ centre.T).argmin(1)
        sums = np.zeros_like(centre)
        np.add.at(sums, near, x)
        size = np.bincount(near, minlength=groups)
        centre = np.where(size[:, None] > 0, sums / np.maximum(size, 1)[:, None], centre)
    return near


@dataclass
class Attention:
    """rows: id -> input row (one more for the start, one for padding); kind: id -> class; leaf: id -> column of its
    class's output; cut: class -> first column (and end). The last class holds the ids without a column."""

    rows: np.ndarray
    kind: np.ndarray
    leaf: np.ndarray
    cut: np.ndarray
    weights: dict[str, np.ndarray] = field(default_factory=dict)

    @classmethod
    def for_counts(cls, pairs: np.ndarray, seed: int = 7) -> Attention:
        """Shapes the model to `before_counts` of the training texts (ids, BEFORE)."""
        counts = pairs.sum(1)
        n = len(counts)
        order = np.lexsort((np.arange(n), -counts))
        rank = np.empty(n, np.int64)
        rank[order] = np.arange(n)
        rows = np.where(rank < OWN_ROWS, rank, OWN_ROWS + np.arange(n) % SHARED_ROWS).astype(np.int16)
        seen = np.flatnonzero(counts)
        kind, groups = np.zeros(n, np.int16), 0
        if len(seen):
            root = max(1, round(len(seen) ** 0.5))
            near = alike(pairs[seen].astype(np.float32), root)
            inner = np.lexsort((-counts[seen], near))  # large groups are cut by frequency
            place = np.arange(len(seen)) - np.searchsorted(near[inner], near[inner])
            part = near[inner] * len(seen) + place // max(1, int(LARGEST * root))
            kind[seen[inner]] = np.cumsum(np.append(0, part[1:] != part[:-1]))
            groups = int(kind.max()) + 1
        kind[counts == 0] = groups
        by_class = seen[np.argsort(kind[seen], kind="stable")]
        leaf = np.zeros(n, np.int64)
        leaf[by_class] = np.arange(len(by_class))
        cut = np.searchsorted(kind[by_class], np.arange(groups + 1))
        rng = np.random.default_rng(seed)

        def normal(*shape: int, scale: float) -> np.ndarray:
            return rng.normal(0, scale, shape).astype(np.float32)

        mass = np.bincount(kind, counts, minlength=groups + 1)
        mass[groups] = 1  # all ids that never came, together
        start = np.log(np.maximum(mass, 1e-3) / mass.sum()).astype(np.float32)
        share = np.log(counts[by_class] / np.maximum(mass[kind[by_class]], 1)).astype(np.float32)
        weights = {
            "embed": normal(OWN_ROWS + SHARED_ROWS + 2, WIDTH, scale=0.3), "query": normal(WIDTH, HEAD, scale=0.2), "key": normal(WIDTH, HEAD, scale=0.2), "value": normal(WIDTH, HEAD, scale=0.2),
            "self": normal(WIDTH, HEAD, scale=0.2), "far": np.zeros(CONTEXT, np.float32), "out": np.concatenate([normal(2 * HEAD, groups + 1, scale=0.05), start[None]]),
            "leaf": np.concatenate([normal(2 * HEAD, len(by_class), scale=0.05), share[None]]),
        }
        return cls(rows, kind, leaf, cut, weights)

    @property
    def start(self) -> int:
        return OWN_ROWS + SHARED_ROWS

    @property
    def evenly(self) -> np.float32:
        """Log share of an id without a column in its class."""
        return np.float32(-np.log(max(int((self.kind == len(self.cut) - 1).sum()), 1)))

    def windows(self, ids: np.ndarray, lengths: np.ndarray, stride: int = STRIDE, some: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
        """Input rows (windows, CONTEXT) and places of the ids to predict in `ids` (windows, stride; -1: none).

        The input before an id is the id before it, or the start for the first id of a text. `some`: numbers of the windows to make.
        """
        first = np.cumsum(lengths) - lengths
        before = np.empty(len(ids), np.int16)
        before[1:] = self.rows[ids[:-1]]
        before[first[lengths > 0]] = self.start
        per = -(-lengths // stride)
        text = np.repeat(np.arange(len(lengths)), per)
        step = (np.arange(int(per.sum())) - np.repeat(np.cumsum(per) - per, per)) * stride
        if some is not None:
            text, step = text[some], step[some]
        place = step[:, None] + np.arange(stride - CONTEXT, stride)
        inside = (place >= 0) & (place < lengths[text][:, None])
        at = np.where(inside, place + first[text][:, None], 0)
        return np.where(inside, before[at], np.int16(self.start + 1)), np.where(inside, at, -1)[:, CONTEXT - stride :]

    def tables(self) -> dict[str, np.ndarray]:
        """Query, key, value and residual of every input row: the layer's products, once per id and not per place.

        Queries hold the scale; values have a column of ones, which sums the attention.
        """
        w = self.weights
        got = {n: w["embed"] @ w[n] for n in ("query", "key", "value", "self")}
        got["query"] *= np.float32(HEAD**-0.5)
        got["value"] = np.concatenate([got["value"], np.ones((len(got["value"]), 1), np.float32)], 1)
        return got

    def mask(self, stride: int) -> np.ndarray:
        q, k = np.arange(CONTEXT - stride, CONTEXT)[:, None], np.arange(CONTEXT)
        return np.where(k <= q, self.weights["far"][np.clip(q - k, 0, CONTEXT - 1)], -1e9).astype(np.float32)

    def steady(self, tables: dict[str, np.ndarray]) -> bool:
        """Whether no logit of the attention can leave `STEADY`, by the norms of queries and keys."""
        norms = [float(np.einsum("ij,ij->i", t, t).max()) ** 0.5 for t in (tables["query"], tables["key"])]
        return norms[0] * norms[1] + float(np.abs(self.weights["far"]).max()) < STEADY

    def forward(self, x: np.ndarray, stride: int, tables: dict[str, np.ndarray], mask: np.ndarray, steady: bool = False) -> tuple:
        """Rows of a padding before a text's start are attended like others: training sees them as well."""
        last = x[:, CONTEXT - stride :]
        q, k, v = tables["query"].take(last, 0), tables["key"].take(x, 0), tables["value"].take(x, 0)
        a = q @ k.transpose(0, 2, 1)
        a += mask
        if not steady:
            a -= a.max(-1, keepdims=True)
        np.exp(a, out=a)
        mixed = a @ v
        h = np.empty((*last.shape, 2 * HEAD + 1), np.float32)
        total = mixed[..., HEAD:]
        np.divide(mixed[..., :HEAD], total, out=h[..., :HEAD])
        h[..., HEAD:-1] = tables["self"].take(last, 0)
        h[..., -1] = 0
        bound = np.abs(h)
        bound += 1
        h /= bound
        h[..., -1] = 1
        return q, k, v, a, mixed, h.reshape(-1, 2 * HEAD + 1)

    def by_class(self, target: np.ndarray) -> tuple[np.ndarray, list[tuple[int, int, int, int]]]:
        """The targets' order by class; and first and end column, first and end place, of each class with several columns."""
        kind = self.kind[target]
        order = np.argsort(kind, kind="stable")
        stop = np.searchsorted(kind[order], np.arange(len(self.cut)))
        parts = zip(self.cut[:-1].tolist(), self.cut[1:].tolist(), stop[:-1].tolist(), stop[1:].tolist())
        return order, [(a, b, x, y) for a, b, x, y in parts if y > x and b - a > 1]

    def in_class(self, h: np.ndarray, target: np.ndarray, parts: list[tuple[int, int, int, int]]) -> tuple:
        """Exponentials of the logits within the targets' classes, for all of `by_class`'s parts in one array, so that they cost few calls.

        Rows of h, their widths, the targets' places in the array, the array, its block for each part, the targets' logits, and the rows' sums.
        """
        columns, rows = (np.array([p[j] - p[i] for p in parts], np.int64) for i, j in ((0, 1), (2, 3)))
        cut = np.append(0, np.cumsum(columns * rows))
        every = np.empty(cut[-1], np.float32)
        blocks = [every[i:j].reshape(-1, c) for i, j, c in zip(cut[:-1].tolist(), cut[1:].tolist(), columns.tolist())]
        for block, (lo, hi, x0, x1) in zip(blocks, parts):
            np.matmul(h[x0:x1], self.weights["leaf"][:, lo:hi], out=block)
        wide = np.repeat(columns, rows)
        some = np.concatenate([np.arange(p[2], p[3]) for p in parts]) if parts else np.zeros(0, np.int64)
        begin = np.cumsum(wide) - wide
        place = begin + self.leaf[target[some]] - np.repeat([p[0] for p in parts], rows).astype(np.int64)
        mine = every[place]
        np.exp(every, out=every)
        return some, wide, place, every, blocks, mine, np.add.reduceat(every, begin) if parts else mine

    def score(self, ids: np.ndarray, lengths: np.ndarray) -> np.ndarray:
        """Natural log probability of each id given what came before it in its text."""
        out = np.zeros(len(ids), np.float32)
        if not len(ids):
            return out
        tables, mask, w = self.tables(), self.mask(STRIDE), self.weights
        x, at = self.windows(ids, lengths)
        evenly, steady = self.evenly, self.steady(tables)
        for lo in range(0, len(x), SCORED):
            part = x[lo : lo + SCORED]
            h = np.concatenate([self.forward(part[k : k + LAYER], STRIDE, tables, mask, steady)[-1] for k in range(0, len(part), LAYER)])
            place = at[lo : lo + SCORED].ravel()
            if place.min() < 0:
                row = np.flatnonzero(place >= 0)
                h, place = h[row], place[row]
            order, parts = self.by_class(ids[place])
            h, place = h[order], place[order]
            target = ids[place]
            got = log_share(h @ w["out"], self.kind[target])
            got[self.kind[target] == len(self.cut) - 1] += evenly
            some, *_, mine, sums = self.in_class(h, target, parts)
            got[some] += mine - np.log(sums)
            out[place] = got
        return out

    def descend(self, batches: Iterable[tuple[np.ndarray, np.ndarray, np.ndarray]], rate: float) -> int:
        """Adam over batches of windows (rows, places, ids), slow at first; returns the number of windows."""
        first = {n: np.zeros_like(w) for n, w in self.weights.items()}
        second = {n: np.zeros_like(w) for n, w in self.weights.items()}
        windows = 0
        for step, (x, at, ids) in enumerate(batches, 1):
            _, grads = self.gradient(x, at, ids)
            windows += len(x)
            now = np.float32(rate * min(1, step / 20) / (1 - 0.9**step))
            unbias = np.float32(1 / (1 - 0.99**step))
            for n, g in grads.items():
                m, s = first[n], second[n]
                m += np.float32(0.1) * (g - m)
                g *= g
                s += np.float32(0.01) * (g - s)
                np.multiply(s, unbias, out=g)
                np.sqrt(g, out=g)
                g += np.float32(1e-8)
                np.divide(m, g, out=g)
                g *= now
                self.weights[n] -= g
            for n in ("out", "leaf"):  # but for the last row, which holds log shares
                np.clip(self.weights[n][:-1], -MOST, MOST, out=self.weights[n][:-1])
                np.minimum(self.weights[n][-1], MOST, out=self.weights[n][-1])
        return windows

    def share(self, ids: np.ndarray, lengths: np.ndarray, turn: int, rounds: int, passes: int, seed: int = 11) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """Batches of a round's windows of these texts: over all rounds every window comes `passes` times."""
        n = int((-(-lengths // CONTEXT)).sum())
        order = np.random.default_rng(seed).permutation(n)
        mine = order[np.arange(n * passes * turn // rounds, n * passes * (turn + 1) // rounds) % max(n, 1)]
        x, at = self.windows(ids, lengths, CONTEXT, mine)
        for lo in range(0, len(mine), BATCH):
            yield x[lo : lo + BATCH], at[lo : lo + BATCH], ids

    def gradient(self, x: np.ndarray, at: np.ndarray, ids: np.ndarray) -> tuple[float, dict[str, np.ndarray]]:
        w, stride = self.weights, at.shape[1]
        tables = self.tables()
        q, k, v, a, mixed, flat = self.forward(x, stride, tables, self.mask(stride), self.steady(tables))
        place = at.ravel()
        here = np.flatnonzero(place >= 0)
        h, target = flat[here], ids[place[here]]
        n = max(len(here), 1)
        g = {name: np.zeros_like(w[name]) for name in ("leaf", "embed")}
        order, parts = self.by_class(target)
        here, h, target = here[order], h[order], target[order]
        d, loss = share_gradient(h @ w["out"], self.kind[target])
        g["out"] = h.T @ d
        g["out"] /= n
        dh = d @ w["out"].T
        _, _, at_target, every, blocks, mine, sums = self.in_class(h, target, parts)
        loss += float((np.log(sums) - mine).sum())
        cut = np.cumsum([len(block) for block in blocks])
        for block, total in zip(blocks, np.split(1 / sums[:, None], cut[:-1])):
            block *= total
        every[at_target] -= 1
        for d, (lo, hi, x0, x1) in zip(blocks, parts):
            g["leaf"][:, lo:hi] = h[x0:x1].T @ d
            dh[x0:x1] += d @ w["leaf"][:, lo:hi].T
        g["leaf"] /= n
        dflat = np.zeros_like(flat)
        slope = 1 - np.abs(h)
        slope *= slope
        slope *= dh
        slope /= np.float32(n)
        dflat[here] = slope
        dflat = dflat.reshape(len(x), stride, -1)
        dmixed, dself = dflat[..., :HEAD], dflat[..., HEAD:-1]
        total, v = mixed[..., HEAD:], v[..., :HEAD]
        a /= total
        dv = a.transpose(0, 2, 1) @ dmixed
        ds = dmixed @ v.transpose(0, 2, 1)
        ds -= np.einsum("bqh,bqh->bq", dmixed, mixed[..., :HEAD])[..., None] / total
        ds *= a
        qi, ki = np.arange(CONTEXT - stride, CONTEXT)[:, None], np.arange(CONTEXT)
        ok = ki <= qi
        g["far"] = np.bincount((qi - ki)[ok], ds.sum(0)[ok], CONTEXT).astype(np.float32)
        dq, dk = ds @ k, ds.transpose(0, 2, 1) @ q
        dq *= np.float32(HEAD**-0.5)
        last, every = x[:, CONTEXT - stride :].ravel(), x.ravel()
        for names, parts, rows in ((("query", "self"), (dq, dself), last), (("key", "value"), (dk, dv), every)):
            order = np.argsort(rows, kind="stable")
            sorted_rows = rows[order]
            first = np.flatnonzero(np.append(True, sorted_rows[1:] != sorted_rows[:-1]))
            both = np.concatenate([p.reshape(-1, HEAD) for p in parts], 1)
            some, table = sorted_rows[first], np.add.reduceat(both[order], first)
            for name, t in zip(names, (table[:, :HEAD], table[:, HEAD:])):
                g[name] = w["embed"][some].T @ t
                g["embed"][some] += t @ w[name].T
        return loss / n, g


def log_share(logits: np.ndarray, column: np.ndarray) -> np.ndarray:
    """Log softmax of each row at one column; `logits` is overwritten."""
    mine = logits[np.arange(len(logits)), column]
    np.exp(logits, out=logits)
    return mine - np.log(logits @ np.ones(logits.shape[1], np.float32))


def share_gradient(logits: np.ndarray, column: np.ndarray) -> tuple[np.ndarray, float]:
    """Gradient of the summed loss of each row at one column, in place of the logits; and that loss."""
    row = np.arange(len(logits))
    mine = logits[row, column]
    np.exp(logits, out=logits)
    total = logits @ np.ones(logits.shape[1], np.float32)
    logits /= total[:, None]
    logits[row, column] -= 1
    return logits, float((np.log(total) - mine).sum())
