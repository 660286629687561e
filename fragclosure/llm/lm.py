"""Causal self-attention scores of documents, on subword ids.

Model. A document is its words' subword ids and an end mark. One head of causal self-attention over a window of
``WINDOW`` ids predicts the class of the next id, and an id has its smoothed share of its class. Windows overlap by
``OVERLAP`` ids, which only give context, so each id is scored once. Attention runs over many windows at once, with
a mask for what comes later. Inside a word the prediction is mixed, by interpolated discounting, with what all
training words do after the same last id and after the same beginning; whatever they leave goes to the attention's
prediction. Shares travel as 16-bit logarithms, so all
probabilities at a place add up to one within 0.05 %.

Learning. Documents whose crc32 of the id as text leaves 0 by 10 are held out. Everything else is learned from all
other documents, whole. Counts of words and of subword ids come through the distinct-word table: a word's count is
summed where its ids are made. What follows inside words is counted over all training words: a bucket's pairs of a
context and what follows go to the context's shard, which answers each bucket. Classes are clusters of ids by their
neighbours, summed over all training ids. The attention's weights start from a short fit on ``START_DOCS`` documents;
then every block of documents fits them further on all its training windows, each once, and the mean of the blocks'
weights, by windows, is the model (local gradient descent, averaged). Sums go through a tree of tasks.

Base. The sum over words and the end of log10((c + 0.1) / (N + 0.1 (V + 1))).

Words are runs of anything but ASCII white space with A-Z lower-cased. Null texts are empty: one end, nothing else.
Without training documents all counts are 0 and the model knows nothing, but scores are finite. Repeated rows are
scored each on its own; rows without an id give no row; other columns are ignored; an empty table gives an empty
result.
"""

from __future__ import annotations

import copy
import math
import zlib
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import bpe, kernels
from .common import fresh, mix64, pack, ranges, shards_for, summed, unpack, written

WINDOW, OVERLAP, WIDTH, CLASSES, SLOTS = 32, 6, 12, 64, 2048
START_DOCS, STEPS, BATCH, LOCAL_BATCH, LOCAL_RATE = 512, 400, 64, 128, 0.004
SCORED_AT_ONCE = 2048  # windows
NEIGHBOURS = 8  # numbers that stand for an id on either side of another
HOLD = 10
DISCOUNTS = (0.7, 0.4)  # after the same beginning, after the same last id
SHARD_BYTES = 4 << 20  # compressed bytes of blocks' words, for each shard of contexts
PREFIX, LAST = np.uint64(0x51ED270B9F2D1A35), np.uint64(0xA0761D6478BD642F)


def held_out(doc: int) -> bool:
    return zlib.crc32(b"%d" % doc) % HOLD == 0


def _fixed() -> dict:
    """What the graphs take whatever the weights."""
    pick, less = (np.zeros((kernels.LANES, kernels.LANES), np.float32) for _ in range(2))
    pick[WIDTH], less[:WIDTH, WIDTH] = 1, -1
    limits = {"thirty": np.array(30, np.float32), "sixty": np.array(60, np.float32), "mask": np.tril(np.ones((WINDOW, WINDOW), np.float32))}
    return limits | {"pick": pick, "less": less, "rows": np.array([-1, kernels.LANES]), "first": np.zeros(1, np.int64)}


FIXED = _fixed()


class Space(dict):
    """Arrays that are used again from call to call, by name. Without ``keep`` each is new."""

    def __init__(self, keep: bool = False, dtype=np.float32):
        super().__init__()
        self.keep, self.dtype = keep, dtype

    def __call__(self, name: str, *shape: int) -> np.ndarray:
        size = math.prod(shape)
        if not self.keep or len(self.get(name, ())) < size:
            self[name] = np.empty(size, self.dtype)
        return self[name][:size].reshape(shape)


class Attention:
    """Weights of the class model. ``slot`` maps an id to its input row, ``group`` to its class."""

    def __init__(self, slot: np.ndarray, group: np.ndarray, classes: int, starts: np.ndarray | None = None, seed: int = 5):
        r = np.random.default_rng(seed)
        self.slot, self.group, self.classes = slot, group, classes
        self.starts = np.ones(classes, bool) if starts is None else starts  # classes of ids that begin a word, or end
        n, d = int(slot.max()) + 1, WIDTH
        draw = lambda *s, scale=0.1: (r.standard_normal(s) * scale).astype(np.float32)
        self.p = {
            "embed": draw(n, d), "place": draw(WINDOW, d), "query": draw(d, d, scale=d**-0.5), "key": draw(d, d, scale=d**-0.5), "value": draw(d, d, scale=d**-0.5),
            "out": draw(d, classes), "bias": np.zeros((classes, classes), np.float32),
        }
        self.tables = [x.astype(np.min_scalar_type(int(x.max()))) for x in (slot, group)]  # small enough to stay near the processor
        self.both = np.stack((np.ones(classes), self.starts), 1).astype(np.float32)
        self.mask = np.where(np.tril(np.ones((WINDOW, WINDOW), bool)), 0, -60).astype(np.float32)

    def flat(self) -> np.ndarray:
        """All weights in a row."""
        return np.concatenate([w.ravel() for w in self.p.values()]).astype(np.float64)

    def unflat(self, x: np.ndarray) -> None:
        at = 0
        for k, w in self.p.items():
            self.p[k] = x[at : at + w.size].reshape(w.shape).astype(np.float32)
            at += w.size

    def session(self, what: str):
        """What runs the steps outside numpy, if it can."""
        if self.p["out"].dtype != np.float32:
            return None
        most = np.abs(self.p["out"]).sum(0).max() + np.abs(self.p["bias"]).max()  # of any logit, as no place makes more than 1
        return kernels.session(what, not most <= 60)

    def laned(self) -> dict:
        """Weights with rows filled up to LANES with zeros, as the graphs take them; rows of ``embed`` have 1 in lane WIDTH."""
        square, out = (np.zeros((2, kernels.LANES, kernels.LANES), np.float32), np.zeros((kernels.LANES, self.classes), np.float32))
        square[0, :WIDTH, :WIDTH] = (self.p["query"] * np.float32(WIDTH**-0.5)) @ self.p["key"].T
        square[1, :WIDTH, :WIDTH] = self.p["value"]
        embed, place = (np.zeros((len(self.p[k]), kernels.LANES), np.float32) for k in ("embed", "place"))
        embed[:, :WIDTH], embed[:, WIDTH], place[:, :WIDTH], out[:WIDTH] = self.p["embed"], 1, self.p["place"], self.p["out"]
        return {"embed": embed, "place": place, "cross": square[0], "value": square[1], "out": out}

    def rows_of(self, ids: np.ndarray, laned: dict, space: Space) -> tuple[np.ndarray, np.ndarray]:
        """Rows of the graphs for windows (n, WINDOW), and their slots."""
        slot = self.tables[0].take(ids).ravel().astype(np.intp)
        x = np.take(laned["embed"], slot, 0, out=space("rows", len(slot), kernels.LANES), mode="clip").reshape(*ids.shape, kernels.LANES)
        x += laned["place"]
        return x, slot

    @staticmethod
    def run(graph, fed: dict) -> list[np.ndarray]:
        """A graph's results; it takes what it needs."""
        fed = FIXED | fed
        return graph.run(None, {x.name: fed[x.name] for x in graph.get_inputs()})

    def hidden(self, ids: np.ndarray, space: Space) -> tuple:
        """What each place of windows (n, WINDOW) makes of the places up to it; a row for each place."""
        p, n = self.p, len(ids)
        slot, group = self.slot[ids].ravel(), self.group[ids].ravel()
        x = np.take(p["embed"], slot, 0, out=space("x", n * WINDOW, WIDTH), mode="clip")
        x.reshape(n, WINDOW, WIDTH)[...] += p["place"]
        qkv = np.matmul(x, np.concatenate((p["query"] * np.float32(WIDTH**-0.5), p["key"], p["value"]), 1), out=space("qkv", n * WINDOW, 3 * WIDTH))
        q, k, v = (y.reshape(n, WINDOW, WIDTH) for y in np.split(qkv, 3, axis=1))
        s = np.matmul(q, k.transpose(0, 2, 1), out=space("s", n, WINDOW, WINDOW))
        np.clip(s, -30, 30, out=s)
        s += self.mask
        np.exp(s, out=s)
        s *= 1 / np.matmul(s, np.ones((WINDOW, 1), np.float32), out=space("weight", n, WINDOW, 1))
        h = np.matmul(s, v, out=space("h", n, WINDOW, WIDTH)).reshape(-1, WIDTH)
        h += x
        np.tanh(h, out=h)
        return slot, group, x, q, k, v, s, h

    def logits(self, h: np.ndarray, group: np.ndarray, space: Space) -> np.ndarray:
        """Of the next class, for rows of what places made and the classes of their ids."""
        out = np.matmul(h, self.p["out"], out=space("logits", len(h), self.classes))
        out += np.take(self.p["bias"], group, 0, out=space("bias", len(h), self.classes), mode="clip")
        return out

    def forward(self, ids: np.ndarray, space: Space | None = None) -> tuple:
        """Logits of the next class at each place of windows (n, WINDOW); a row for each place."""
        space = Space(dtype=self.p["out"].dtype) if space is None else space
        made = self.hidden(ids, space)
        return self.logits(made[-1], made[1], space), made

    def log_probabilities(self, ids: np.ndarray, targets: np.ndarray, live: np.ndarray | None = None, space: Space | None = None) -> tuple[np.ndarray, np.ndarray]:
        """ln P(class of target) and ln P(any class that begins a word) at each place, or each ``live`` one in a row."""
        if (runs := self.session("score")) is not None:
            own, start = self._by_graph(runs, ids, targets, np.arange(ids.size) if live is None else np.flatnonzero(live), Space() if space is None else space)
            return (own.reshape(ids.shape), start.reshape(ids.shape)) if live is None else (own, start)
        space = Space(dtype=self.p["out"].dtype) if space is None else space
        _, group, *_, h = self.hidden(ids, space)
        want = self.group[targets if live is None else targets[live]].ravel()
        if live is not None:
            on = np.flatnonzero(live)
            h, group = np.take(h, on, 0, out=space("live", len(on), WIDTH), mode="clip"), group[on]
        logits = self.logits(h, group, space)
        np.clip(logits, -60, 60, out=logits)
        picked = logits[np.arange(len(want)), want]
        np.exp(logits, out=logits)
        total, start = np.log(logits @ self.both).T
        shape = ids.shape if live is None else want.shape
        return (picked - total).reshape(shape), (start - total).reshape(shape)

    def _by_graph(self, graphs: tuple, ids: np.ndarray, targets: np.ndarray, on: np.ndarray, space: Space) -> tuple[np.ndarray, np.ndarray]:
        """``log_probabilities`` of the places ``on``. Places after ids of one class are taken together, as they share a bias."""
        laned, h, batch = self.laned(), space("made", ids.size, kernels.LANES), LOCAL_BATCH * WINDOW
        fed = {k: (FIXED | laned)[k] for k in ("cross", "value", "pick", "mask", "thirty", "rows")}
        for k in range(0, len(ids), LOCAL_BATCH):
            fed["x"], _ = self.rows_of(ids[k : k + LOCAL_BATCH], laned, space)
            h[k * WINDOW : k * WINDOW + batch] = graphs[0].run(None, fed)[0]
        order = np.argsort(group := self.tables[1].take(ids.ravel().take(on)), kind="stable")
        group, at = group.take(order), on.take(order)
        want = self.tables[1].take(targets.ravel().take(at)).astype(np.intp)
        h = np.take(h, at, 0, out=space("sorted", len(at), kernels.LANES), mode="clip")
        picked, sums, out = np.empty(len(on), np.float32), np.empty((len(on), 2), np.float32), laned["out"]
        cuts = np.searchsorted(group, np.arange(self.classes + 1))
        fed = {"out": out, "starts": self.both} | ({"sixty": FIXED["sixty"]} if len(graphs[1].get_inputs()) > 3 else {})
        for g in np.flatnonzero(np.diff(cuts)).tolist():
            out[WIDTH] = self.p["bias"][g] / h[0, WIDTH]  # that lane is the same in all rows
            for a in range(cuts[g], cuts[g + 1], batch):
                own = slice(a, min(a + batch, cuts[g + 1]))
                fed["h"] = h[own]
                logits, sums[own] = graphs[1].run(None, fed)
                picked[own] = logits.ravel().take(np.arange(0, logits.size, self.classes) + want[own])
        logs, both = np.log(sums), np.empty((2, len(on)), np.float32)
        both[0, order], both[1, order] = picked - logs[:, 0], logs[:, 1] - logs[:, 0]
        return both[0], both[1]

    def gradients(self, ids: np.ndarray, targets: np.ndarray, live: np.ndarray, loss: bool = True, space: Space | None = None) -> tuple[float, dict]:
        """Mean loss over live places (if asked for) and its gradients."""
        if not loss and (run := self.session("gradients")) is not None:
            laned, space = self.laned(), Space() if space is None else space
            x, slot = self.rows_of(ids, laned, space)
            group, want = (self.tables[1].take(y).ravel().astype(np.intp) for y in (ids, targets))
            b, dead = np.take(self.p["bias"], group, 0, out=space("bias", len(group), self.classes), mode="clip"), np.flatnonzero(~live)
            b[dead] = -1000  # all of such a place's probability is its target's, so that it has no gradient
            b[dead, want[dead]] = 1000
            fed = laned | {"x": x, "b": b, "out_t": laned["out"].T.copy(), "taken": np.full(len(want), -1, np.float32), "embed0": np.zeros_like(laned["embed"]), "bias0": np.zeros_like(self.p["bias"])}
            fed |= {"slot1": slot[:, None], "group1": group[:, None], "want": np.stack((np.arange(len(want)), want), 1)}
            scale = np.float32(1 / max(1, live.size - len(dead)))
            made = dict(zip(("embed", "place", "cross", "value", "out", "bias"), self.run(run, fed), strict=True))
            for y in made.values():
                y *= scale
            cross = made.pop("cross")[:WIDTH, :WIDTH] * np.float32(WIDTH**-0.5)
            out = {"embed": made["embed"][:, :WIDTH], "place": made["place"][:, :WIDTH], "value": made["value"][:WIDTH, :WIDTH], "out": made["out"][:WIDTH], "bias": made["bias"]}
            out["query"], out["key"] = cross @ self.p["key"], cross.T @ self.p["query"]
            return 0.0, out
        space = Space(dtype=self.p["out"].dtype) if space is None else space
        p, n_windows = self.p, len(ids)
        g, (slot, group, x, q, k, v, s, h) = self.forward(ids, space)
        np.clip(g, -60, 60, out=g)
        np.exp(g, out=g)
        on = live.ravel()
        want, rows, n = self.group[targets].ravel(), np.arange(len(on)), max(1, int(on.sum()))
        total = g @ self.both[:, 0]
        value = float(np.log(total[on] / g[rows, want][on]).sum() / n) if loss else 0.0
        g *= (on / (n * total)).astype(np.float32)[:, None]  # now the gradient by the logits
        g[rows, want] -= on / np.float32(n)
        out = {"out": h.T @ g, "bias": np.zeros_like(p["bias"])}
        order = np.argsort(group.astype(np.uint16), kind="stable")
        first = np.flatnonzero(np.diff(group[order], prepend=-1))  # rows of one class lie together
        out["bias"][group[order[first]]] = np.add.reduceat(np.take(g, order, 0, out=space("bias", len(h), self.classes), mode="clip"), first, 0)
        gh = np.matmul(g, p["out"].T, out=space("gh", len(h), WIDTH))
        np.multiply(h, h, out=h)
        np.subtract(1, h, out=h)
        gh *= h
        gh3 = gh.reshape(n_windows, WINDOW, WIDTH)
        gs = np.matmul(gh3, v.transpose(0, 2, 1), out=space("gs", n_windows, WINDOW, WINDOW))
        # a row's products with its weights add up to its gradient times what the weights made of the values
        made = np.matmul(s, v, out=space("made", n_windows, WINDOW, WIDTH))
        made *= gh3
        gs -= np.matmul(made, np.ones((WIDTH, 1), np.float32))
        gs *= s
        each = space("each", len(h), 3 * WIDTH)  # gradients by q, k and v side by side
        gq, gk, gv = (y.reshape(n_windows, WINDOW, WIDTH) for y in np.split(each, 3, axis=1))
        np.matmul(gs, k, out=gq)
        np.matmul(gs.transpose(0, 2, 1), q, out=gk)
        np.matmul(s.transpose(0, 2, 1), gh3, out=gv)
        gq *= np.float32(WIDTH**-0.5)  # q came out scaled, so the gradient by k is already
        names = ("query", "key", "value")
        for name, d in zip(names, np.split(x.T @ each, 3, axis=1), strict=True):
            out[name] = d
        gx = np.matmul(each, np.concatenate([p[name].T for name in names]), out=space("gx", len(h), WIDTH))
        gx += gh
        out["place"] = gx.reshape(n_windows, WINDOW, WIDTH).sum(0)
        out["embed"] = np.empty_like(p["embed"])
        for j in range(WIDTH):
            out["embed"][:, j] = np.bincount(slot, gx[:, j], len(p["embed"]))
        return value, out

    def fit(self, windows: tuple[np.ndarray, np.ndarray, np.ndarray], steps: int = STEPS, rate: float = 0.02) -> list[float]:
        """Adam over batches of windows drawn at random; returns the losses."""
        r = np.random.default_rng(11)
        return self._adam(windows, [r.integers(0, len(windows[0]), BATCH) for _ in range(steps)], rate, True)

    def fit_once(self, windows: tuple[np.ndarray, np.ndarray, np.ndarray], seed: int, rate: float = LOCAL_RATE) -> None:
        """Adam over all windows, each once, in random order."""
        order = np.random.default_rng(seed).permutation(len(windows[0]))
        self._adam(windows, [order[at : at + LOCAL_BATCH] for at in range(0, len(order), LOCAL_BATCH)], rate, False)

    def _adam(self, windows: tuple, batches: list[np.ndarray], rate: float, watch: bool) -> list[float]:
        losses, steps, space = [], len(batches), Space(keep=True)
        p, at = np.concatenate([w.ravel() for w in self.p.values()]), 0
        for k, w in self.p.items():
            self.p[k], at = p[at : at + w.size].reshape(w.shape), at + w.size
        a, b, root = np.zeros_like(p), np.zeros_like(p), np.empty_like(p)
        for step, at in enumerate(batches, 1):
            loss, grad = self.gradients(*(w[at] for w in windows), loss=watch, space=space)
            losses.append(loss)
            now = rate * min(1, step / 20) * (1 - step / (steps + 1))
            g = np.concatenate([grad[k].ravel() for k in self.p])
            # the same as a += 0.1 (g - a), b += 0.01 (g g - b), p -= now (a / (1 - 0.9^step)) / (sqrt(b / (1 - 0.99^step)) + 1e-7)
            a *= np.float32(0.9)
            b *= np.float32(0.99)
            np.multiply(g, g, out=root)
            root *= np.float32(0.01)
            b += root
            g *= np.float32(0.1)
            a += g
            np.sqrt(b, out=root)
            root += np.float32(1e-7 * (1 - 0.99**step) ** 0.5)
            np.divide(a, root, out=root)
            root *= np.float32(now * (1 - 0.99**step) ** 0.5 / (1 - 0.9**step))
            p -= root
        return losses


def windows_of(sizes: np.ndarray, ids: np.ndarray, end: int, overlap: int = OVERLAP) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Windows over documents of ``sizes`` ids each, end marks included, that lie one after another in ``ids``.

    Inputs, targets, targets' places in ``ids``, live places and each window's document. Each id is live once.
    """
    step = WINDOW - overlap
    count = 1 + np.maximum(0, -(-(sizes - WINDOW) // step))
    doc = np.repeat(np.arange(len(sizes)), count)
    first = ranges(np.zeros(len(sizes), np.int64), count) * step
    place = first[:, None] + np.arange(WINDOW)  # of the target in its document
    begins, inside = np.cumsum(sizes) - sizes, place < sizes[doc][:, None]
    at = place + begins[doc][:, None]
    at *= inside
    padded = ids if len(ids) else np.array([end])
    before = np.empty_like(padded)  # what each id follows
    before[1:] = padded[:-1]
    before[begins] = end
    inputs = before.take(at)
    inputs[~inside] = end
    live = inside & ((first[:, None] == 0) | (np.arange(WINDOW) >= overlap))
    return inputs, padded.take(at), at, live, doc


def distinct_pairs(context: np.ndarray, following: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The distinct pairs, sorted by context, and each entry's place among them."""
    order = np.lexsort((following, context))
    c, f = context[order], following[order]
    new = np.ones(len(c), bool)
    new[1:] = (c[1:] != c[:-1]) | (f[1:] != f[:-1])
    back = np.empty(len(c), np.int64)
    back[order] = np.cumsum(new) - 1
    return c[new], f[new], back


def shares(context: np.ndarray, following: np.ndarray, weight: np.ndarray, discount: float) -> tuple[np.ndarray, np.ndarray]:
    """For each entry its pair's discounted share of the context, and what the context leaves for the level below."""
    c, _, back = distinct_pairs(context, following)
    n = np.bincount(back, weight, len(c))
    of = np.cumsum(np.concatenate(([True], c[1:] != c[:-1]))[: len(c)]) - 1
    total = np.bincount(of, n) if len(of) else np.empty(0)
    share = np.maximum(n - discount, 0) / np.maximum(total[of], 1e-30)  # without training uses nothing is shared
    left = 1 - np.bincount(of, share) if len(of) else total
    return share[back].astype(np.float32), left[of][back].astype(np.float32)


def contexts_of(lengths: np.ndarray, ids: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """After each id of each word: a hash of the word so far, one of the id, and what follows (0 for the word's end)."""
    starts = np.cumsum(lengths) - lengths
    plain = ids.astype(np.uint64)
    plain += np.uint64(1)
    so_far = np.zeros(len(ids), np.uint64)
    words, k = np.flatnonzero(lengths > 0), 0
    run = np.zeros(len(lengths), np.uint64)
    while len(words):
        run[words] = mix64(run[words] + plain[starts[words] + k] * PREFIX)
        so_far[starts[words] + k] = run[words]
        k += 1
        words = words[lengths[words] > k]
    following = np.zeros(len(ids), np.uint64)
    if len(ids):
        following[:-1] = plain[1:]
        following[(starts + lengths - 1)[lengths > 0]] = 0
    return so_far, mix64(plain * LAST), following


def weights_of(lengths: np.ndarray, uses: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """What each id of each word weighs in the table by beginnings and in the table by last ids."""
    weight = np.repeat(uses, lengths).astype(float)
    return weight, np.log1p(weight)


def mixed(upper: tuple[np.ndarray, np.ndarray], lower: tuple[np.ndarray, np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """(a, b) of what follows each id, from (share, left) of both tables."""
    return upper[0] + upper[1] * lower[0], upper[1] * lower[1]


def placed_mix(lengths: np.ndarray, starts: np.ndarray, a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(a, b) of each id given those before it in its word, and of each word's end; first ids have (0, 1)."""
    own_a, own_b = np.zeros(len(a), np.float32), np.ones(len(a), np.float32)
    if not len(a):
        return own_a, own_b, np.ones(len(lengths), np.float32), np.zeros(len(lengths), np.float32)
    own_a[1:], own_b[1:] = a[:-1], b[:-1]  # a place after an id predicts the next one
    own_a[starts[lengths > 0]], own_b[starts[lengths > 0]] = 0, 1
    end = np.clip(starts + lengths - 1, 0, len(a) - 1)
    return own_a, own_b, np.where(lengths > 0, a[end], 1).astype(np.float32), np.where(lengths > 0, b[end], 0).astype(np.float32)


class WordTables:
    """Mixture weights inside words, on one machine: p(next) = a + b * attention's p(next)."""

    def __init__(self, lengths: np.ndarray, ids: np.ndarray, uses: np.ndarray):
        self.lengths, self.ids, self.uses = lengths, ids, uses

    def mix(self, lengths: np.ndarray, ids: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """(a, b) of each id given those before it in its word, and of each word's end; first ids have (0, 1)."""
        every = np.concatenate((self.lengths, lengths))
        *contexts, following = contexts_of(every, np.concatenate((self.ids, ids)))
        weights = weights_of(every, np.concatenate((self.uses, np.zeros(len(lengths)))))
        levels = [[x[len(self.ids) :] for x in shares(c, following, w, d)] for c, w, d in zip(contexts, weights, DISCOUNTS, strict=True)]
        return placed_mix(lengths, np.cumsum(lengths) - lengths, *mixed(*levels))


@lru_cache(1)
def signs(vocabulary: int) -> np.ndarray:
    """What stands for each id beside another one."""
    return np.random.default_rng(3).standard_normal((vocabulary, NEIGHBOURS)).astype(np.float32)


def neighbours(ids: np.ndarray, sign: np.ndarray) -> np.ndarray:
    """For each id of the vocabulary the sums of what stands before and after it in ``ids``: (ids, 2 NEIGHBOURS)."""
    n = len(sign)
    pairs, times = np.unique(ids[:-1].astype(np.int64) * n + ids[1:], return_counts=True)  # pairs repeat, so each is summed once
    a, b = np.divmod(pairs, n)
    before = [np.bincount(b, sign[a, k] * times, n) for k in range(NEIGHBOURS)]
    after = [np.bincount(a, sign[b, k] * times, n) for k in range(NEIGHBOURS)]
    return np.stack(before + after, 1)


def cluster_ids(near: np.ndarray, counts: np.ndarray, begins: np.ndarray, classes: int = CLASSES) -> np.ndarray:
    """A class for each id, from its neighbours' sums; half the classes for ids that begin words."""
    half = classes // 2
    x = (near / (np.sqrt((near * near).sum(1, keepdims=True)) + 1e-6)).astype(np.float32)
    out = np.zeros(len(counts), np.int64)
    for side, base in ((begins, 0), (~begins, half)):
        often = np.flatnonzero((counts >= 5) & side)
        if len(often) < half:
            own = np.flatnonzero(side)
            out[own] = base + np.argsort(np.argsort(-counts[own], kind="stable"), kind="stable") % half
            continue
        often = often[np.argsort(-counts[often], kind="stable")]
        weight = np.sqrt(counts[often])
        centres = x[often[:half]].copy()
        for _ in range(12):
            group = (x[often] @ centres.T).argmax(1)
            for c in range(half):
                own = group == c
                if own.any():
                    mean = (x[often][own] * weight[own, None]).sum(0)
                    centres[c] = mean / (np.sqrt((mean * mean).sum()) + 1e-6)
        own = (x @ centres.T).argmax(1)
        own[counts < 1] = half - 1  # no training text holds them
        out[side] = base + own[side]
    return out


def _bucket(vocabulary_file: bytes, vocabulary: int, shards: int):
    """A bucket's distinct words with training counts (kind 1), their numbers in each block (0), and sums (3).

    Kind 2 are the pairs of a context and what follows it, for each level and each shard of contexts.
    """

    def run(table: pa.Table) -> pa.Table:
        words, numbers = bpe.Numbers(), []
        for body in table.column("body"):
            w = unpack(body.as_py()).split(b"\n")
            numbers.append(np.fromiter(map(words.__getitem__, w), np.int64, len(w)))
        uses = np.zeros(len(words), np.int64)
        for r, c in zip(numbers, table.column("counts"), strict=True):
            uses[r] += bpe.unplaned(unpack(c.as_py()))
        lengths, ids = bpe.encode_spaced(vocabulary_file, words.order)
        bucket = table.column("bucket")[0].as_py()
        plain = lambda x: pack(bpe.planes(x, int(x.max(initial=0))))
        rows = [(0, b, bucket, -1, plain(r), None, None) for b, r in zip(table.column("block").to_pylist(), numbers, strict=True)]
        rows.append((1, -1, bucket, -1, plain(lengths), pack(ids.astype(np.uint16)), plain(uses)))
        *contexts, following = contexts_of(lengths, ids)
        for level, (context, weight) in enumerate(zip(contexts, weights_of(lengths, uses), strict=True)):
            c, f, back = distinct_pairs(context, following)
            n = np.bincount(back, weight, len(c))
            cuts = np.searchsorted(_shard(c, shards), np.arange(shards + 1))
            for k in np.flatnonzero(np.diff(cuts)).tolist():
                own = slice(cuts[k], cuts[k + 1])
                rows.append((2, -1, bucket, level * shards + k, pack(np.diff(c[own], prepend=np.uint64(0))), pack(f[own].astype(np.uint32)), pack(n[own])))
        sums = np.bincount(ids, np.repeat(uses, lengths).astype(float), vocabulary).astype(np.int64)
        rows.append((3, -1, bucket, -1, None, None, pack(np.concatenate(([int((uses > 0).sum()), int(uses.sum())], sums)))))
        return pa.table([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), _BUCKET.types, strict=True)], schema=_BUCKET)

    return run


_BUCKET = pa.schema([("kind", pa.int32()), ("block", pa.int64()), ("bucket", pa.int32()), ("shard", pa.int32()), ("x", pa.binary()), ("y", pa.binary()), ("z", pa.binary())])


def _shard(context: np.ndarray, shards: int) -> np.ndarray:
    return (context >> np.uint64(64 - (shards - 1).bit_length())).astype(np.int64) if shards > 1 else np.zeros(len(context), np.int64)


def _shares(shards: int):
    """One shard of a level's contexts: to each bucket (share, left) of its pairs, over the words of all buckets."""
    schema = pa.schema([("bucket", pa.int32()), ("shard", pa.int32()), ("share", pa.binary()), ("left", pa.binary())])

    def run(table: pa.Table) -> pa.Table:
        table = table.sort_by("bucket")
        c = [np.cumsum(unpack(x.as_py(), np.uint64), dtype=np.uint64) for x in table.column("x")]
        ends = np.cumsum([len(x) for x in c])[:-1]
        f, n = (np.concatenate([unpack(x.as_py(), t) for x in table.column(name)]) for name, t in (("y", np.uint32), ("z", np.float64)))
        shard = table.column("shard")[0].as_py()
        both = [np.split(x, ends) for x in shares(np.concatenate(c), f, n, DISCOUNTS[shard // shards])]
        return pa.table([table.column("bucket"), table.column("shard"), *(pa.array(map(pack, x), pa.binary()) for x in both)], schema=schema)

    return run


def _mixtures(shards: int):
    """A bucket's words back to their blocks, with (a, b) of what follows each id."""
    schema = pa.schema([("block", pa.int64()), ("bucket", pa.int32()), *((x, pa.binary()) for x in ("lengths", "ids", "uses", "mix"))])

    def run(words: pa.Table, answers: pa.Table) -> pa.Table:
        kinds = words.column("kind").to_pylist()
        x, y, z = (words.column(k)[kinds.index(1)].as_py() for k in "xyz")
        lengths, ids, uses = bpe.unplaned(unpack(x)), unpack(y, np.uint16), bpe.unplaned(unpack(z))
        *contexts, following = contexts_of(lengths, ids.astype(np.int64))
        answers, levels = answers.sort_by("shard"), []
        of = np.array(answers.column("shard").to_pylist(), np.int64) // shards
        for level, context in enumerate(contexts):
            back = distinct_pairs(context, following)[2]
            at = np.flatnonzero(of == level).tolist()
            levels.append([np.concatenate([np.empty(0, np.float32), *(unpack(answers.column(k)[i].as_py(), np.float32) for i in at)])[back] for k in ("share", "left")])
        mix = np.stack(mixed(*levels))
        starts = np.cumsum(lengths) - lengths
        rows = []
        plain = lambda v: pack(bpe.planes(v, int(v.max(initial=0))))
        for kind, block, bucket, numbers in zip(kinds, *(words.column(k).to_pylist() for k in ("block", "bucket", "x")), strict=True):
            if kind == 0:
                r = bpe.unplaned(unpack(numbers))
                at = ranges(starts[r], lengths[r])
                rows.append((block, bucket, plain(lengths[r]), pack(b"\x02" + ids[at].tobytes()), plain(uses[r]), pack(bpe.shares_packed(mix[:, at]))))
        return pa.table([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), schema.types, strict=True)], schema=schema)

    return run


def score(docs: DataFrame, vocabulary_file: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, held_out, n_tokens, n_known, train_tokens, base_score, score) of every row."""
    spark = docs.sparkSession
    vocabulary = bpe.spaced_size(vocabulary_file) + 1  # and the end
    end = vocabulary - 1
    cols = bpe.identified(docs, id_col, text_col)
    train = cols.where(F.crc32(F.col("d").cast("string").cast("binary")) % HOLD != 0)
    n_docs = train.count()
    with open(vocabulary_file, "rb") as f:
        data = f.read()
    shared = spark.sparkContext.broadcast(data)
    table = bpe.blocks_table(cols, lower=True, counted=lambda d: not held_out(d))
    own = table.where("kind = 1").select("bucket", "block", "counts", "body")
    shards = shards_for(own.agg(F.sum(F.length("body"))).first()[0] or 0, SHARD_BYTES)
    words = written(own.groupBy("bucket").applyInArrow(_bucket_of(shared, vocabulary, shards), "kind int, block long, bucket int, shard int, x binary, y binary, z binary"), ("kind",))
    following = words.where("kind = 2").select("bucket", "shard", "x", "y", "z").groupBy("shard").applyInArrow(_shares(shards), "bucket int, shard int, share binary, left binary")
    sides = fresh(words.where("kind in (0, 1)").select("kind", "block", "bucket", "x", "y", "z")).groupBy("bucket").cogroup(fresh(following).groupBy("bucket"))
    # read three times, block by block: to find classes, to fit, to score
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    answers = written(sides.applyInArrow(_mixtures(shards), "block long, bucket int, lengths binary, ids binary, uses binary, mix binary").repartition(n, "block"), bucketed="block")
    blocks = table.where("kind = 0").select("block", "docs", "counts", "body", "dealt")

    def each_block(finish, schema, fields, columns=("lengths", "ids"), enrich=None, whole=None):
        both = fresh(blocks).groupBy("block").cogroup(fresh(answers.select("block", "bucket", *columns)).groupBy("block"))
        return both.applyInArrow(bpe.place(finish, schema, enrich, whole), fields)

    sums = summed(words.where("kind = 3").select("z"), "int64")
    sums = np.zeros(vocabulary + 2, np.int64) if sums is None else sums
    distinct, n, counts = int(sums[0]) + (n_docs > 0), int(sums[1]) + n_docs, sums[2:].copy()
    counts[end] = n_docs
    model, inner = learn(spark, train, each_block, data, vocabulary, counts, n_docs)
    parts = spark.sparkContext.broadcast((model, inner))  # of the vocabulary's size
    below = np.log10(n + 0.1 * (distinct + 1)) if n or distinct else -1.0
    schema = pa.schema([(id_col, pa.int64()), ("held_out", pa.bool_()), ("n_tokens", pa.int64()), ("n_known", pa.int64()), ("train_tokens", pa.int64()), ("base_score", pa.float64()), ("score", pa.float64())])

    def enrich(lengths, starts, ids, mix):
        """Mixture weights of a block's distinct words, whose ids lie in any order."""
        a, b, last_a, last_b = placed_mix(lengths, starts, *mix)
        return (a, b), (last_a, last_b, lengths)

    def finish(d, ends, ids, word_ends, uses, pieces, per_word):
        attention, inner_shares = parts.value
        (a, b), (last_a, last_b, lengths) = pieces, per_word
        sizes = np.diff(ends) + 1
        stop = np.cumsum(sizes) - 1  # places of the end marks once they are put in
        place = np.ones(int(sizes.sum()), bool)
        place[stop] = False
        seq, mix_a, mix_b, begins = np.full(len(place), end), np.ones(len(place), np.float32), np.zeros(len(place), np.float32), np.ones(len(place), bool)
        seq[place], mix_a[place], mix_b[place] = ids, a, b
        first = np.cumsum(lengths) - lengths  # of each word among the ids
        at = np.flatnonzero(place)[np.minimum(first, max(0, len(ids) - 1))] if len(ids) else np.empty(0, np.int64)
        begins[place] = False
        begins[at] = True
        # a word's first id, or the document's end, follows the word before it; at the beginning nothing else can
        words_in = np.diff(word_ends)
        inner = np.ones(len(lengths), bool)
        inner[word_ends[:-1][words_in > 0]] = False
        mix_a[at], mix_b[at] = 1, 0
        mix_a[at[inner]], mix_b[at[inner]] = last_a[np.flatnonzero(inner) - 1], last_b[np.flatnonzero(inner) - 1]
        some = words_in > 0
        mix_a[stop[some]], mix_b[stop[some]] = last_a[word_ends[1:][some] - 1], last_b[word_ends[1:][some] - 1]
        inputs, targets, where, live, _ = windows_of(sizes, seq.astype(np.min_scalar_type(end)), end)
        space, by_place = Space(keep=True), np.empty(len(seq), np.float32)
        for k in range(0, len(inputs), SCORED_AT_ONCE):
            i, t, w, on = (x[k : k + SCORED_AT_ONCE] for x in (inputs, targets, where, live))
            own, start = attention.log_probabilities(i, t, on, space)
            w = w[on]
            own += inner_shares.take(t[on])
            wa, wb, first = mix_a.take(w), mix_b.take(w), begins.take(w)
            # ln(a / P(begins) + b) + own at beginnings, else ln(a + b exp(own))
            part = np.exp(np.where(first, -start, own))
            at_first = np.where(first, wa, wb) * part + np.where(first, wb, wa) + np.float32(1e-30)
            by_place[w] = np.log(at_first) + np.where(first, own, 0)
        total = np.add.reduceat(by_place, stop - sizes + 1, dtype=np.float64) if len(d) else np.zeros(0)  # each place is live once
        word = np.log10(uses + 0.1) - below
        sums = np.concatenate(([0.0], np.cumsum(word)))[word_ends]
        known = np.concatenate(([0], np.cumsum(uses > 0)))[word_ends]
        base = np.diff(sums) + (np.log10(n_docs + 0.1) - below)
        return pa.table([pa.array(d), pa.array([held_out(x) for x in d.tolist()]), pa.array(np.diff(word_ends) + 1), pa.array(np.diff(known) + int(n_docs > 0)), pa.array(np.full(len(d), n)), pa.array(base), pa.array(total / np.log(10))], schema=schema)

    fields = f"`{id_col}` long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double"
    return each_block(finish, schema, fields, ("lengths", "ids", "uses", "mix"), enrich)


def _bucket_of(shared, vocabulary: int, shards: int):
    def run(table: pa.Table) -> pa.Table:
        return _bucket(shared.value, vocabulary, shards)(table)

    return run


def _training_ids(d: np.ndarray, ends: np.ndarray, ids: np.ndarray, end: int) -> tuple[np.ndarray, np.ndarray]:
    """Sizes and ids of the training documents among ``d``, each with its end mark."""
    own = np.array([not held_out(x) for x in d.tolist()], bool)
    sizes = np.diff(ends)
    keep = np.repeat(own, sizes)
    sizes = sizes[own] + 1
    out = np.full(int(sizes.sum()), end, np.int64)
    place = np.ones(len(out), bool)
    place[np.cumsum(sizes) - 1] = False
    out[place] = ids[keep]
    return sizes, out


_PACKED = pa.schema([("packed", pa.binary())])


def learn(spark, train: DataFrame, each_block, data: bytes, vocabulary: int, counts: np.ndarray, n_docs: int) -> tuple[Attention, np.ndarray]:
    """The attention fitted on all training documents, and ln of each id's share of its class."""
    end = vocabulary - 1
    begins = bpe.begins_word(data, vocabulary)

    def near(d, ends, ids):
        _, own = _training_ids(d, ends, ids, end)
        return neighbours(np.concatenate(([end], own)), signs(vocabulary)) if len(own) else None

    def add(found: list) -> pa.Table:
        found = [x for x in found if x is not None]
        return pa.table({"packed": pa.array([pack(sum(found).astype(np.float32))], pa.binary())}) if found else _PACKED.empty_table()

    sums = summed(each_block(near, _PACKED, "packed binary", whole=add), "float32") if n_docs else None
    sums = np.zeros((vocabulary, 2 * NEIGHBOURS)) if sums is None else sums.reshape(vocabulary, -1)
    group = cluster_ids(sums, counts, begins)
    group[end] = CLASSES  # the end is a class of its own
    rank = np.argsort(np.argsort(-counts, kind="stable"), kind="stable")
    slot = np.where(rank < SLOTS, rank, SLOTS + group)
    slot[end] = SLOTS + CLASSES + 1
    starts = np.arange(CLASSES + 1) < CLASSES // 2
    starts[CLASSES] = True
    model = Attention(slot, group, CLASSES + 1, starts)
    smooth = counts + 0.1
    inner = (np.log(smooth) - np.log(np.bincount(group, smooth, CLASSES + 1))[group]).astype(np.float32)
    if not n_docs:
        return model, inner
    first = train.where("t is not null").orderBy(F.xxhash64("d", F.lit(9)), "d").limit(START_DOCS).select(F.col("t").cast("binary").alias("t")).collect()
    texts = [np.append(bpe.encode_spaced(data, bytes(r.t).lower().split())[1], end) for r in first]
    if texts:
        inputs, targets, _, live, _ = windows_of(np.array([len(x) for x in texts], np.int64), np.concatenate(texts), end)
        model.fit((inputs, targets, live))
    begun = spark.sparkContext.broadcast(model)

    def windows(d, ends, ids):
        sizes, own = _training_ids(d, ends, ids, end)
        inputs, targets, _, live, _ = windows_of(sizes, own.astype(np.min_scalar_type(end)), end, 0)
        return inputs, targets, live

    def further(found: list) -> pa.Table:
        """A block's weights times its windows, and how many these are."""
        own = tuple(np.concatenate(x) for x in zip(*found, strict=True)) if found else ([],)
        if not len(own[0]):
            return _PACKED.empty_table()
        local = copy.deepcopy(begun.value)
        local.fit_once(own, seed=len(own[0]))
        return pa.table({"packed": pa.array([pack(np.append(local.flat() * len(own[0]), len(own[0])))], pa.binary())})

    total = summed(each_block(windows, _PACKED, "packed binary", whole=further), "float64")
    if total is not None:
        model.unflat(total[:-1] / total[-1])
    return model, inner
