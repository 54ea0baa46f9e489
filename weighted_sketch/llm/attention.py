"""A small causal self-attention language model over subword ids, in numpy, with its gradients.

A position's input is the embedding of its subword plus the embedding of its place in the window. One attention head (queries from
the position before the one to predict, a learned bias for each distance) gives a hidden vector of the positions before, to which the
two last subwords add the product of a vector of each. The next subword is drawn by a softmax in the form of a binary tree: each id is a leaf, and each node on its path is a two-way softmax
whose logit is the node's logit given the last subword (from counts) plus the product of the hidden vector with the
node's vector. The two shares of a node sum to one, so the probabilities of all ids do.

Windows overlap: a window scores its last `STRIDE` positions and sees those before them as well, so each position of a text is
scored once, with at least `WINDOW - STRIDE` positions of context where the text has them.
"""

from __future__ import annotations

import heapq
from dataclasses import dataclass

import numpy as np

STRIDE = 32
WINDOW = 48
BEFORE = WINDOW - STRIDE
WIDTH = 16
#: Nodes nearest to the root, whose logits come from one matrix product.
TOP = 64
#: Logits beyond this are cut, in both directions alike.
STEEP = 15.0


@dataclass
class Tree:
    """Paths of all ids: `nodes` and `sign` (1 for the right branch, -1 for the left) one after another, of `near` top nodes and then `far` others."""

    nodes: np.ndarray
    sign: np.ndarray
    start: np.ndarray
    near: np.ndarray
    far: np.ndarray
    base: np.ndarray
    used: int

    @classmethod
    def of_counts(cls, counts: np.ndarray, add: float = 0.05) -> Tree:
        """The code tree of least expected depth; node numbers grow as their weight falls, so the root is 0."""
        v = len(counts)
        heap = [(float(c) + add, i) for i, c in enumerate(counts)]
        heapq.heapify(heap)
        parent, branch = np.zeros(2 * v - 1, np.int64), np.zeros(2 * v - 1, bool)
        for new in range(v, 2 * v - 1):
            a, b = heapq.heappop(heap), heapq.heappop(heap)
            parent[a[1]] = parent[b[1]] = new
            branch[b[1]] = True
            heapq.heappush(heap, (a[0] + b[0], new))
        root = 2 * v - 2
        parent[root] = root
        at, numbers, rights = np.arange(v), [], []
        while (at != root).any():
            up = parent[at]
            numbers.append(np.where(at != root, root - up, -1))
            rights.append(branch[at])
            at = up
        number, right = np.stack(numbers[::-1], 1), np.stack(rights[::-1], 1)
        real = number >= 0
        total, taken = np.zeros(v - 1), np.zeros(v - 1)
        for j in range(number.shape[1]):
            own = real[:, j]
            total += np.bincount(number[own, j], weights=counts[own], minlength=v - 1)
            taken += np.bincount(number[own, j], weights=counts[own] * right[own, j], minlength=v - 1)
        depth, near = real.sum(1), (real & (number < TOP)).sum(1)
        base = np.log((taken + add) / (total - taken + add)).astype(np.float32)
        # nodes that no counted id passes keep their logit whatever comes before
        used = max(1, int(np.flatnonzero(total > 0).max(initial=0)) + 1)
        return cls(number[real], np.where(right[real], 1, -1).astype(np.float32), np.cumsum(depth) - depth, near, depth - near, base, used)


def ranges(starts: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """Concatenated ranges [start, start + count)."""
    total = int(counts.sum())
    if not total:
        return np.zeros(0, np.int64)
    return np.arange(total) + np.repeat(starts - (np.cumsum(counts) - counts), counts)


def added(at: np.ndarray, rows: np.ndarray, n: int) -> np.ndarray:
    """(n, width): the sums of the rows that go to each of n places, column by column, so that places and sums stay in the cache."""
    out = np.empty((n, rows.shape[1]), rows.dtype)
    for i in range(rows.shape[1]):
        out[:, i] = np.bincount(at, weights=rows[:, i], minlength=n)
    return out


@dataclass
class Grams:
    """Node logits given the last subword, for the most frequent last subwords (one row for all others) and the nodes of most weight."""

    row: np.ndarray
    logit: np.ndarray


@dataclass
class Weights:
    """token, skip, gate: a row for each id that occurs (`slot`), and one for all others; place; query, key, value; lag: by distance; node."""

    slot: np.ndarray
    token: np.ndarray
    skip: np.ndarray
    gate: np.ndarray
    place: np.ndarray
    query: np.ndarray
    key: np.ndarray
    value: np.ndarray
    lag: np.ndarray
    node: np.ndarray

    NAMES = ("token", "skip", "gate", "place", "query", "key", "value", "lag", "node")

    @classmethod
    def start(cls, slot: np.ndarray, nodes: int, width: int = WIDTH) -> Weights:
        rng = np.random.default_rng(0)
        normal = lambda scale, *shape: (scale * rng.standard_normal(shape)).astype(np.float32)
        one = 1 / np.sqrt(width)
        return cls(slot, normal(0.3, int(slot.max()) + 1, width), np.zeros((int(slot.max()) + 1, width), np.float32), np.ones((int(slot.max()) + 1, width), np.float32), normal(0.1, WINDOW, width), normal(one, width, width), normal(one, width, width), np.eye(width, dtype=np.float32), np.zeros(WINDOW, np.float32), np.zeros((nodes, width), np.float32))

    def flat(self) -> np.ndarray:
        return np.concatenate([getattr(self, n).ravel() for n in self.NAMES])

    def filled(self, values: np.ndarray, kind: type = np.float32) -> Weights:
        parts, at = [], 0
        for n in self.NAMES:
            old = getattr(self, n)
            parts.append(values[at : at + old.size].reshape(old.shape).astype(kind))
            at += old.size
        return Weights(self.slot, *parts)


def windows(starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(first scored position, text) of all windows of texts [start, end)."""
    counts = -(-(ends - starts) // STRIDE)
    text = np.repeat(np.arange(len(starts)), counts)
    number = np.arange(counts.sum()) - np.repeat(np.cumsum(counts) - counts, counts)
    return starts[text] + STRIDE * number, text


def gather(ids: np.ndarray, end: int, first: np.ndarray, low: np.ndarray, high: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Ids (windows, WINDOW) and whether a position belongs to the text [low, high); `end` stands where it doesn't."""
    at = first[:, None] + np.arange(-BEFORE, STRIDE)[None, :]
    valid = (at >= low[:, None]) & (at < high[:, None])
    x = ids.take(at, mode="clip")
    x[~valid] = end
    return x, valid


_ROW = np.arange(STRIDE)[:, None] + BEFORE
_COLUMN = np.arange(WINDOW)[None, :]
_CAUSAL = _COLUMN < _ROW
_DISTANCE = np.where(_CAUSAL, _ROW - _COLUMN - 1, 0)


class Network:
    """The model on batches of windows."""

    def __init__(self, weights: Weights, tree: Tree, grams: Grams):
        self.w, self.tree, self.grams = weights, tree, grams
        # paths through the top nodes as rows of one length, filled up with a last column that takes nothing from a path
        levels = max(4, -(-int(tree.near.max()) // 4) * 4)
        at, inside = tree.start[:, None] + np.arange(levels), np.arange(levels) < tree.near[:, None]
        self.near = np.where(inside, tree.nodes.take(at, mode="clip"), TOP)
        self.near_sign = np.where(inside, tree.sign.take(at, mode="clip"), 1000).astype(grams.logit.dtype)
        # logits of the top nodes given the last subword, in a table that stays in the cache
        width = min(TOP, grams.logit.shape[1])
        self.top = np.full((len(grams.logit), TOP + 1), 1e4, grams.logit.dtype)
        self.top[:, :TOP] = np.pad(tree.base[:TOP], (0, max(0, TOP - len(tree.base))))
        self.top[:, :width] = grams.logit[:, :width]

    def _attend(self, x: np.ndarray, valid: np.ndarray):
        """(hidden vectors (windows * STRIDE, width), what the gradients need)."""
        w, n, d = self.w, len(x), self.w.token.shape[1]
        slots = w.slot.take(x)
        inputs = w.token.take(slots, axis=0)
        inputs += w.place
        flat = inputs.reshape(-1, d)
        asking = inputs[:, BEFORE - 1 : -1].reshape(-1, d)
        q = asking.reshape(n, STRIDE, d) @ w.query
        k = inputs @ w.key
        v = np.empty((n, WINDOW, d + 1), inputs.dtype)
        v[:, :, d] = 1  # the last column sums the weights
        v[:, :, :d] = inputs @ w.value
        e = q @ k.transpose(0, 2, 1)
        e += np.where(_CAUSAL, w.lag[_DISTANCE], -1e4)
        np.minimum(e, 20, out=e)
        np.exp(e, out=e)
        short = np.flatnonzero(~valid[:, 0])
        e[short] *= valid[short, None, :]
        summed = e @ v
        total = summed[:, :, d:] + 1e-9
        seen = (summed[:, :, :d] / total).reshape(-1, d)
        skip, gate = w.skip.take(slots[:, BEFORE - 2 : -2].ravel(), axis=0), w.gate.take(slots[:, BEFORE - 1 : -1].ravel(), axis=0)
        hidden = skip * gate
        hidden += seen
        return hidden, (slots, flat, asking, q, k, v, e, total, seen, skip, gate)

    def _entries(self, path: np.ndarray, nodes: np.ndarray, line: np.ndarray, product: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(the exponential of the other branch's lead, branch signs) of path entries; line: where each one's row of gram logits begins."""
        width = self.grams.logit.shape[1]
        rest = np.flatnonzero(nodes >= width)
        at = line + nodes
        if len(rest):
            at[rest] = 0
        logit = self.grams.logit.ravel().take(at)
        if len(rest):
            logit[rest] = self.tree.base[nodes[rest]]
        logit += product
        np.clip(logit, -STEEP, STEEP, out=logit)
        sign = self.tree.sign.take(path)
        logit *= sign
        np.negative(logit, out=logit)
        return np.exp(logit, out=logit), sign

    def logprob(self, x: np.ndarray, valid: np.ndarray, train: bool = False):
        """(windows, STRIDE) natural log-probabilities of the scored positions, 0 where there is no text; with train the gradients too.

        Gradients are those of the mean log-probability of the scored positions. Each window has matrix products of its own on the
        way to the log-probabilities, so they don't change, to the last bit, with the windows beside it.
        """
        w, tree = self.w, self.tree
        hidden, kept = self._attend(x, valid)
        scored = valid[:, BEFORE:].ravel()
        keep = None if scored.all() else np.flatnonzero(scored)
        of = (lambda a: a) if keep is None else (lambda a: a.take(keep, axis=0))
        y, last = of(x[:, BEFORE:].ravel()), of(x[:, BEFORE - 1 : -1].ravel())
        n, known, d = len(y), len(w.node), hidden.shape[1]
        row = self.grams.row.take(last)
        # nodes near the root: one product for all; others one by one
        head = min(TOP, known)
        vectors = np.zeros((TOP + 1, d), hidden.dtype)
        vectors[:head] = w.node[:head]
        wide = of((hidden.reshape(len(x), STRIDE, d) @ vectors.T).reshape(-1, TOP + 1))
        wide += self.top.take(row, axis=0)
        place = self.near.take(y, axis=0)
        place += np.arange(0, n * (TOP + 1), TOP + 1)[:, None]
        other, sign = wide.ravel().take(place), self.near_sign.take(y, axis=0)
        np.clip(other, -STEEP, STEEP, out=other)
        other *= sign
        np.negative(other, out=other)
        np.exp(other, out=other)
        one = other + 1
        # four at a time stay in the range of single precision
        lp = -sum(np.log(one[:, i] * one[:, i + 1] * one[:, i + 2] * one[:, i + 3]) for i in range(0, one.shape[1], 4))
        # the rest of the paths, level by level: a position comes once in a level
        first, far = (tree.start + tree.near).take(y), tree.far.take(y)
        deep, levels = np.flatnonzero(far), []
        while len(deep):
            levels.append(deep)
            deep = deep[far.take(deep) > len(levels)]
        owner = np.concatenate([*levels, deep])
        cut = np.cumsum([0, *map(len, levels)])
        path = first.take(owner)
        path += np.repeat(np.arange(len(levels)), np.diff(cut))
        nodes = tree.nodes.take(path)
        fixed = np.flatnonzero(nodes >= known)
        own = w.node.take(np.minimum(nodes, known - 1), axis=0)
        own[fixed] = 0
        hidden_kept = of(hidden)
        facing = hidden_kept.take(owner, axis=0)
        other2, sign2 = self._entries(path, nodes, (row * self.grams.logit.shape[1]).take(owner), np.einsum("nd,nd->n", own, facing))
        lp -= np.bincount(owner, weights=np.log(1 + other2), minlength=n)
        out = np.zeros(len(scored), hidden.dtype)
        out[slice(None) if keep is None else keep] = lp
        out = out.reshape(len(x), STRIDE)
        if not train:
            return out
        # the derivative by a logit is the sign times the other branch's share
        share = hidden.dtype.type(1 / max(1, n))
        other /= one
        other *= sign
        other *= share
        wide[:] = 0
        wide.ravel()[place] = other
        g2 = other2 / (1 + other2) * sign2 * share
        g2[fixed] = 0
        facing *= g2[:, None]
        own *= g2[:, None]
        d_node = added(np.minimum(nodes, known - 1), facing, known)
        d_node[:head] += (wide.T @ hidden_kept)[:head]
        d_hidden = wide @ vectors
        for i, level in enumerate(levels):
            d_hidden[level] += own[cut[i] : cut[i + 1]]
        if keep is not None:
            d_kept, d_hidden = d_hidden, np.zeros_like(hidden)
            d_hidden[keep] = d_kept
        return out, self._attend_back(d_hidden, kept) | {"node": d_node}

    def _attend_back(self, d_hidden, kept) -> dict[str, np.ndarray]:
        slots, flat, asking, q, k, v, e, total, seen, skip, gate = kept
        w, n, d = self.w, len(slots), seen.shape[1]
        back = np.empty((n, STRIDE, d + 1), seen.dtype)
        back[:, :, :d] = d_hidden.reshape(n, STRIDE, d)
        back[:, :, d] = -np.einsum("nd,nd->n", d_hidden, seen).reshape(n, STRIDE)
        back /= total
        d_e = back @ v.transpose(0, 2, 1)
        d_e *= e
        d_v = (e.transpose(0, 2, 1) @ back)[:, :, :d].reshape(-1, d)
        d_q, d_k = (d_e @ k).reshape(-1, d), (d_e.transpose(0, 2, 1) @ q).reshape(-1, d)
        d_inputs = (d_k @ w.key.T + d_v @ w.value.T).reshape(n, WINDOW, d)
        d_inputs[:, BEFORE - 1 : -1] += (d_q @ w.query.T).reshape(n, STRIDE, d)
        d_token = added(slots.ravel(), d_inputs.reshape(-1, d), len(w.token))
        d_skip, d_gate = added(slots[:, BEFORE - 2 : -2].ravel(), d_hidden * gate, len(w.token)), added(slots[:, BEFORE - 1 : -1].ravel(), d_hidden * skip, len(w.token))
        d_lag = np.bincount(_DISTANCE[_CAUSAL], weights=d_e.sum(0)[_CAUSAL], minlength=WINDOW).astype(flat.dtype)
        return {"token": d_token, "skip": d_skip, "gate": d_gate, "place": d_inputs.sum(0), "query": asking.T @ d_q, "key": flat.T @ d_k, "value": flat.T @ d_v, "lag": d_lag}


class Trainer:
    """Adam on batches of windows; a batch of fewer windows than a full one moves the weights by less, and so do later steps (after
    those `done` before) and the first ones, whose moments are rough."""

    def __init__(self, network: Network, full: int = 512, done: int = 0, rate: float = 0.02, warm: int = 20):
        self.network, self.full, self.done, self.rate, self.warm = network, full, done, rate, warm
        self.m = {n: np.zeros_like(getattr(network.w, n)) for n in Weights.NAMES}
        self.v = {n: np.zeros_like(getattr(network.w, n)) for n in Weights.NAMES}
        self.steps = self.windows = 0

    def step(self, x: np.ndarray, valid: np.ndarray) -> float:
        """The batch's summed log-probability before the step."""
        lp, gradients = self.network.logprob(x, valid, train=True)
        self.steps += 1
        self.windows += len(x)
        rate = self.rate / np.sqrt(1 + (self.done + self.steps) / 100) * min(1.0, len(x) / self.full) * min(1.0, self.steps / self.warm)
        rate *= np.sqrt(1 - 0.98**self.steps) / (1 - 0.9**self.steps)
        for name, g in gradients.items():
            m, v = self.m[name], self.v[name]
            m += np.float32(0.1) * (g - m)
            v += np.float32(0.02) * (g * g - v)
            value = getattr(self.network.w, name)
            value += np.float32(rate) * m / (np.sqrt(v) + np.float32(1e-8))
        return float(lp.sum())
