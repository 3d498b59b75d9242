"""A small causal self-attention model over subword ids, in numpy.

A position attends to itself and the positions before it in its window; a linear layer turns what
it gathers into weights of a few experts. Each expert is a distribution over *all* ids, so a
prediction is an exact probability without a sum over the vocabulary. Ids enter by fixed vectors
(what they occur with); the attention and its output layer are trained by Adam on sums of
gradients, the experts by expectation-maximisation on the same passes. Sums do not depend on how
sequences are dealt to tasks, but for rounding.
"""

from __future__ import annotations

import numpy as np

SPAN = 32  # positions of a window
OVERLAP = 16  # positions that a window repeats from the one before, as context only
SHAPES = ("P", "Q", "K", "A", "W0", "W1", "b")
LARGE = 60.0  # no score of the attention is above this
NEVER = np.triu(np.full((SPAN, SPAN), -1e9, np.float32), 1)
BATCH = 128  # windows of a batch


def flat(p: dict) -> np.ndarray:
    return np.concatenate([np.asarray(p[k], float).ravel() for k in SHAPES])


def shaped(v: np.ndarray, like: dict) -> dict:
    out, at = {}, 0
    for k in SHAPES:
        out[k] = v[at : at + like[k].size].reshape(like[k].shape).astype(np.float32)
        at += like[k].size
    return out


def times(z: np.ndarray, w: np.ndarray) -> np.ndarray:
    """``z @ w`` as one product of matrices, whatever the leading dimensions of z."""
    return (z.reshape(-1, z.shape[-1]) @ w).reshape(*z.shape[:-1], w.shape[1])


class Net:
    """E: a vector for each input id (the last one stands before a sequence); T: ids by experts."""

    def __init__(self, vectors: np.ndarray, centers: np.ndarray, experts: np.ndarray, beta: float, own: float, seed: int):
        d, m = vectors.shape[1], len(centers)
        rng = np.random.default_rng(seed)
        noise = lambda *s: (rng.standard_normal(s) * 0.1).astype(np.float32)
        self.E = np.vstack([vectors, np.zeros((1, d))]).astype(np.float32)
        self.T = experts.astype(np.float32)
        # At first, weights are those of the experts whose centers are near: to the last id by the
        # share ``own``, to what attention gathers by the rest.
        near = 2 * beta * centers.T
        b = -beta * (centers**2).sum(axis=1)
        self.p = {
            "P": np.zeros((SPAN, d), np.float32), "Q": noise(d, d) * np.float32(d**-0.5), "K": noise(d, d),
            "A": np.minimum(1.0, (np.arange(SPAN) + 1) / 6).astype(np.float32),
            "W0": (own * near).astype(np.float32), "W1": ((1 - own) * near).astype(np.float32), "b": b.astype(np.float32),
        }

        self.calm()

    @property
    def begin(self) -> int:
        return len(self.E) - 1

    def calm(self) -> None:
        """Keep attention's scores below ``LARGE``, so that no exponential overflows."""
        longest = np.sqrt((self.E**2).sum(axis=1).max()) + np.sqrt((self.p["P"] ** 2).sum(axis=1).max())
        most = longest**2 * np.linalg.norm(self.p["Q"], 2) * np.linalg.norm(self.p["K"], 2)
        if most > LARGE:
            self.p["Q"] = (self.p["Q"] * (LARGE / most)).astype(np.float32)


def attend(net: Net, before: np.ndarray, skip: int):
    """Weights of the experts at the positions behind the first ``skip``; before: windows by input ids."""
    p, t = net.p, before.shape[1]
    x = np.take(net.E, before, axis=0)
    x += p["P"][:t]
    own = np.ascontiguousarray(x[:, skip:])
    q, k = times(own, p["Q"]), times(x, p["K"])
    e = q @ k.transpose(0, 2, 1)
    e += NEVER[skip:t, :t]
    np.exp(e, out=e)  # weights are kept so small that this can't overflow
    r = 1 / times(e, np.ones((t, 1), np.float32))
    c = e @ x
    c *= r
    lifted = c * p["A"][skip:t, None]
    z = times(own, p["W0"])
    z += times(lifted, p["W1"])
    z += p["b"]
    z -= z.max(axis=-1, keepdims=True)
    np.exp(z, out=z)
    z /= times(z, np.ones((z.shape[-1], 1), np.float32))
    return z, (x, own, q, k, e, r, c, lifted)


def gradient(net: Net, before: np.ndarray, target: np.ndarray, mask: np.ndarray, skip: int):
    """Sum of losses, gradients of that sum, and each position's shares of the experts. mask: the
    weight of each position behind the first ``skip``."""
    p, t = net.p, before.shape[1]
    pi, (x, own, q, k, e, r, c, lifted) = attend(net, before, skip)
    share = pi * np.take(net.T, target, axis=0)
    mix = times(share, np.ones((share.shape[-1], 1), np.float32))
    np.maximum(mix, 1e-30, out=mix)
    share /= mix
    loss = -float((np.log(mix[..., 0]) * mask).sum())
    pi -= share
    pi *= mask[..., None]
    dz = pi
    two = lambda z: z.reshape(-1, z.shape[-1])
    g = {"W0": two(own).T @ two(dz), "W1": two(lifted).T @ two(dz), "b": two(dz).sum(axis=0)}
    dc = times(dz, p["W1"].T)
    g["A"] = np.zeros(SPAN, dz.dtype)
    g["A"][skip:t] = (dc * c).sum(axis=(0, 2))
    dc *= p["A"][skip:t, None]
    dc *= r
    ds = dc @ x.transpose(0, 2, 1)
    ds *= e
    e_sum = times(ds, np.ones((t, 1), ds.dtype))
    dx = e.transpose(0, 2, 1) @ dc
    e *= e_sum * r
    ds -= e
    dq, dk = ds @ k, ds.transpose(0, 2, 1) @ q
    g["Q"], g["K"] = two(own).T @ two(dq), two(x).T @ two(dk)
    dx += times(dk, p["K"].T)
    dx[:, skip:] += times(dq, p["Q"].T) + times(dz, p["W0"].T)
    g["P"] = np.zeros_like(p["P"])
    g["P"][:t] = dx.sum(axis=0)
    share *= mask[..., None]
    return loss, g, share


def windows(sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Windows over sequences that lie one behind the other: the place of each window's first
    position, the first position that it scores, and its length. Each place is scored once."""
    step = SPAN - OVERLAP
    starts = np.cumsum(sizes) - sizes
    n = np.where(sizes > 0, 1 + np.maximum(0, -(-(sizes - SPAN) // step)), 0)
    owner = np.repeat(np.arange(len(sizes)), n)
    k = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
    first = starts[owner] + k * step
    length = np.minimum(SPAN, starts[owner] + sizes[owner] - first)
    return first, np.where(k > 0, OVERLAP, 0), length


def batches(ids: np.ndarray, sizes: np.ndarray, before: np.ndarray):
    """``(places, before, targets, valid, skip)`` of batches of windows; before: the input at each
    position of ``ids``."""
    begin, skip, length = windows(sizes)
    places = np.arange(SPAN)
    for context in np.unique(skip):
        order = np.flatnonzero(skip == context)
        order = order[np.argsort(length[order], kind="stable")]  # short windows share short batches
        for lo in range(0, len(order), BATCH):
            some = order[lo : lo + BATCH]
            t = int(length[some[-1]])
            at = np.minimum(begin[some][:, None] + places[:t], len(ids) - 1)
            own = at[:, context:]
            yield own, np.take(before, at), np.take(ids, own), places[context:t] < length[some][:, None], int(context)


def shifted(net: Net, ids: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """Each id's predecessor in its sequence; ``net.begin`` for the first."""
    before = np.empty(len(ids), np.int64)
    before[1:] = ids[:-1]
    before[(np.cumsum(sizes) - sizes)[sizes > 0]] = net.begin
    return before


def score_sequences(net: Net, ids: np.ndarray, sizes: np.ndarray, inputs: np.ndarray | None = None) -> np.ndarray:
    """log10 probability of each id given the inputs up to it in its sequence; ids: sequences one
    behind the other. inputs: the ids before each one, unless others are given."""
    out = np.zeros(len(ids))
    if not len(ids):
        return out
    for own, before, target, valid, skip in batches(ids, sizes, shifted(net, ids, sizes) if inputs is None else inputs):
        pi, _ = attend(net, before, skip)
        pi *= np.take(net.T, target, axis=0)
        mix = times(pi, np.ones((pi.shape[-1], 1), np.float32))[..., 0]
        out[own[valid]] = np.log10(np.maximum(mix[valid], 1e-30))
    return out


def lesson(net: Net, ids: np.ndarray, sizes: np.ndarray, inputs: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """What a pass over the sequences adds up: the gradient, then the loss and the number of
    positions; and the ids met with each expert's share of them."""
    total, loss, n = np.zeros(flat(net.p).size), 0.0, 0.0
    targets, shares = [], []
    if not len(ids):
        return np.concatenate([total, [loss, n]]), np.empty(0, np.int64), np.empty((0, net.T.shape[1]))
    for _, before, target, valid, skip in batches(ids, sizes, shifted(net, ids, sizes) if inputs is None else inputs):
        mask = valid.astype(np.float32)
        part, g, share = gradient(net, before, target, mask, skip)
        total += flat(g)
        loss += part
        n += float(mask.sum())
        targets.append(target.ravel())
        shares.append(share.reshape(-1, share.shape[-1]))
    total = np.concatenate([total, [loss, n]])
    target = np.concatenate(targets)
    order = np.argsort(target.astype(np.uint16), kind="stable")  # ids fit 16 bits
    key = target[order]
    start = np.flatnonzero(np.concatenate(([True], key[1:] != key[:-1])))
    whole = np.take(np.concatenate(shares), order, axis=0)
    return total, key[start], np.add.reduceat(whole, start, axis=0, dtype=np.float64)


class Teacher:
    """Adam for the weights, expectation-maximisation for the experts, from sums of lessons."""

    def __init__(self, net: Net, base: np.ndarray, rate: float = 0.04, memory: float = 0.75):
        self.net, self.base, self.rate, self.memory = net, base, rate, memory
        self.t, size = 0, flat(net.p).size
        self.m, self.s = np.zeros(size), np.zeros(size)
        self.counts = np.zeros(net.T.shape)

    def learn(self, sums: np.ndarray, ids: np.ndarray, shares: np.ndarray) -> float:
        """The mean loss before this step (natural logarithm), or nan without positions."""
        net, n = self.net, sums[-1]
        if n <= 0:
            return float("nan")
        g = sums[:-2] / n
        self.t += 1
        self.m = 0.8 * self.m + 0.2 * g
        self.s = 0.95 * self.s + 0.05 * g * g
        step = self.m / (1 - 0.8**self.t) / (np.sqrt(self.s / (1 - 0.95**self.t)) + 1e-6)
        net.p = shaped(flat(net.p) - self.rate * step, net.p)
        net.calm()
        self.counts *= self.memory
        self.counts[ids] += shares
        net.T = smoothed(self.counts, self.base)
        return float(sums[-2] / n)


def smoothed(counts: np.ndarray, base: np.ndarray) -> np.ndarray:
    """Experts from counts (ids by experts): each keeps a hundredth for the ids' common shares."""
    total = counts.sum(axis=0)
    some = 0.01 * total + 1.0
    return ((counts + base[:, None] * some) / (total + some)).astype(np.float32)


def clusters(x: np.ndarray, weight: np.ndarray, k: int, rounds: int = 12) -> tuple[np.ndarray, np.ndarray]:
    """Weighted k-means, started from far points: ``(center of each row, centers)``. The same for
    the same input."""
    heavy = np.argsort(-weight, kind="stable")[:4096]
    picked = [int(heavy[0])]
    far = ((x[heavy] - x[heavy[0]]) ** 2).sum(axis=1)
    while len(picked) < min(k, len(heavy)):
        nxt = int(heavy[np.argmax(far * np.sqrt(weight[heavy]))])
        picked.append(nxt)
        far = np.minimum(far, ((x[heavy] - x[nxt]) ** 2).sum(axis=1))
    centers = x[picked].astype(float)
    if len(centers) < k:
        centers = np.concatenate([centers, np.repeat(centers[-1:], k - len(centers), axis=0)])
    for _ in range(rounds):
        own = np.argmax(2 * x @ centers.T - (centers**2).sum(axis=1), axis=1)
        mass = np.bincount(own, weight, k)
        for j in range(x.shape[1]):
            sums = np.bincount(own, weight * x[:, j], k)
            centers[:, j] = np.where(mass > 0, sums / np.maximum(mass, 1e-9), centers[:, j])
    return np.argmax(2 * x @ centers.T - (centers**2).sum(axis=1), axis=1), centers
