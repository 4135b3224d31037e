"""A small causal self-attention network in numpy: one block over a window of subword types, whose head is a softmax over classes of types.

A class's prior is its share of the successors of the type before (a count table), so the network learns what context adds to it: the next type has probability proportional to its share among those successors
times the exponential of its class's logit. Every class is of one kind, the start of a word or its inside, so the chance of a kind is a sum of classes. Trained by Adam on all windows of the streams that come in, in one pass.

A window is CONTEXT places that are only looked at and TARGETS places that are scored; the next window begins TARGETS places later. Context places need keys and values alone, as there is one block."""

from __future__ import annotations

import numpy as np

CONTEXT, TARGETS, DIM, HIDDEN, CLASSES, OWN = 16, 16, 24, 48, 64, 52
WINDOW = CONTEXT + TARGETS
#: Windows worked on at a time: what they need fits a processor's cache.
PART = 64
#: Logits stay within this distance of 0.
MOST = 30


def init(n_types: int, seed: int = 5) -> dict[str, np.ndarray]:
    rng = np.random.default_rng(seed)
    shape = {"E": (n_types + 2, DIM), "P": (WINDOW, DIM), "Wq": (DIM, DIM), "Wk": (DIM, DIM), "Wv": (DIM, DIM), "Wo": (DIM, DIM), "W1": (DIM, HIDDEN), "W2": (HIDDEN, DIM), "Wc": (DIM, CLASSES)}
    net = {k: (rng.standard_normal(s) * (0.3 if k in "EP" else s[0] ** -0.5)).astype(np.float32) for k, s in shape.items()}
    return net | {"b1": np.zeros(HIDDEN, np.float32), "bc": np.zeros(CLASSES, np.float32)}


#: Target j sees the places up to its own.
_CAUSAL = np.tri(TARGETS, WINDOW, CONTEXT, np.float32)


def projected(net) -> dict[str, np.ndarray]:
    """Query, key, value and embedding of every type and of every place: a window's are their sums, so that scoring looks them up."""
    scaled = {"q": net["Wq"] * np.float32(DIM**-0.5), "k": net["Wk"], "v": net["Wv"], "o": np.eye(DIM, dtype=np.float32)}
    return {f"E{c}": net["E"] @ w for c, w in scaled.items()} | {f"P{c}": net["P"] @ w for c, w in scaled.items()}


def at_most(x: np.ndarray, most: float) -> np.ndarray:
    """x in place, no entry further from 0 than ``most``; as a rule none is."""
    if x.size and (x.max() > most or x.min() < -most):
        np.clip(x, np.asarray(-most, x.dtype), np.asarray(most, x.dtype), out=x)
    return x


def block(net, x: np.ndarray, looked: dict | None = None):
    """(windows, WINDOW) types -> the block's output at the targets and what the backward pass needs."""
    if looked is None:
        e = net["E"][x]
        e += net["P"]
        own = np.ascontiguousarray(e[:, CONTEXT:])
        q = (flat(own) @ (net["Wq"] * np.float32(DIM**-0.5))).reshape(own.shape)
        k, v = ((flat(e) @ net[w]).reshape(e.shape) for w in ("Wk", "Wv"))
    else:
        e, y = None, np.ascontiguousarray(x[:, CONTEXT:])
        q, own, k, v = (np.take(looked["E" + c], i, axis=0) for c, i in (("q", y), ("o", y), ("k", x), ("v", x)))
        q += looked["Pq"][CONTEXT:]
        own += looked["Po"][CONTEXT:]
        k += looked["Pk"]
        v += looked["Pv"]
    a = at_most(q @ k.transpose(0, 2, 1), 80)
    np.exp(a, out=a)
    a *= _CAUSAL
    a /= (flat(a) @ np.ones(WINDOW, a.dtype)).reshape(a.shape[:2])[..., None]
    o = a @ v
    # one product of all rows instead of one a window
    h1 = flat(o) @ net["Wo"]
    h1 += flat(own)
    f = h1 @ net["W1"]
    f += net["b1"]
    np.maximum(f, 0, out=f)
    h = f @ net["W2"]
    h += h1
    return h.reshape(o.shape), (e, q, k, v, a, o, h1, f)


def flat(t: np.ndarray) -> np.ndarray:
    return t.reshape(-1, t.shape[-1])


def head(net, h, prior):
    """Unnormalised class probabilities under the prior, and the logits."""
    logits = h @ net["Wc"]
    logits += net["bc"]
    at_most(logits, MOST)
    p = np.exp(logits)
    p *= prior
    return p, logits


def row_sums(rows: np.ndarray, at: np.ndarray, n: int) -> np.ndarray:
    """(n, width) sums of rows by their index."""
    # a stable sort of small numbers counts
    at = at.astype(np.uint16) if n <= 2**16 else at
    order = np.argsort(at, kind="stable")
    at = at[order]
    first = np.flatnonzero(np.append(True, at[1:] != at[:-1]))
    out = np.zeros((n, rows.shape[1]), rows.dtype)
    out[at[first]] = np.add.reduceat(rows[order], first, axis=0)
    return out


def gradients(net, x, keep, cls, prior):
    """Mean negative log likelihood that the network adds to the count table's, over kept targets, and its gradients."""
    h, (e, q, k, v, a, o, h1, f) = block(net, x)
    n, at, own, scale = len(cls), np.arange(len(cls)), np.ascontiguousarray(e[:, CONTEXT:]), np.asarray(DIM**-0.5, e.dtype)
    hk, kept = flat(h)[keep.ravel()], keep.ravel()
    p, logits = head(net, hk, prior)
    z = p @ np.ones(p.shape[1], p.dtype)
    loss = float((np.log(z) - logits[at, cls]).mean())
    p /= z[:, None]
    p[at, cls] -= 1
    p /= n
    dh = np.zeros_like(flat(h))
    dh[kept] = p @ net["Wc"].T
    out = {"Wc": hk.T @ p, "bc": p.sum(0)}
    df = dh @ net["W2"].T
    df *= f > 0
    out |= {"W2": f.T @ dh, "W1": h1.T @ df, "b1": df.sum(0)}
    dh1 = df @ net["W1"].T
    dh1 += dh
    do = (dh1 @ net["Wo"].T).reshape(o.shape)
    out["Wo"] = flat(o).T @ dh1
    da, dv = do @ v.transpose(0, 2, 1), a.transpose(0, 2, 1) @ do
    da -= (flat(da * a) @ np.ones(WINDOW, a.dtype)).reshape(a.shape[:2])[..., None]
    da *= a
    dq, dk = flat(da @ k) * scale, da.transpose(0, 2, 1) @ q
    out |= {"Wq": flat(own).T @ dq, "Wk": flat(e).T @ flat(dk), "Wv": flat(e).T @ flat(dv)}
    de = flat(dk) @ net["Wk"].T
    de += flat(dv) @ net["Wv"].T
    de = de.reshape(e.shape)
    de[:, CONTEXT:] += (dh1 + dq @ net["Wq"].T).reshape(own.shape)
    out["P"], out["E"] = de.sum(0), row_sums(flat(de), x.ravel(), len(net["E"]))
    return loss, out


def windows(n_types: int, streams: list[np.ndarray]):
    """Overlapping windows over streams of types, each begun by a start mark: inputs (windows, WINDOW), and which of the TARGETS places hold a target, in stream order, every target once."""
    start, pad = n_types, n_types + 1
    rows, keeps = [], []
    for s in streams:
        n = len(s)
        count = max(1, -(-n // TARGETS))
        inputs = np.full(CONTEXT + count * TARGETS, pad, np.int32)
        inputs[CONTEXT], inputs[CONTEXT + 1 : CONTEXT + n] = start, s[:-1]
        keep = np.ones((count, TARGETS), bool)
        keep[-1, n - (count - 1) * TARGETS :] = False
        rows.append(np.lib.stride_tricks.sliding_window_view(inputs, WINDOW)[::TARGETS])
        keeps.append(keep)
    return np.concatenate(rows), np.concatenate(keeps)


class Training:
    """A network that learns from streams as they come; what it keeps of them is itself. Every window is learned from once an epoch."""

    def __init__(self, n_types: int, cls_of, class_shares, net=None, rate: float = 0.01, batch: int = 192, seed: int = 9):
        if net is None:
            net = init(n_types)
            net["Wc"] *= np.float32(0.1)
        self.net = {k: w.copy() for k, w in net.items()}
        self.m, self.v = ({k: np.zeros_like(w) for k, w in net.items()} for _ in range(2))
        self.n_types, self.cls_of, self.class_shares, self.rate, self.batch = n_types, cls_of, class_shares, rate, batch
        self.rng, self.steps, self.targets = np.random.default_rng(seed), 0, 0

    def learn(self, streams: list[np.ndarray], rows: np.ndarray, epochs: int = 1) -> None:
        """rows: for every type of the streams the row of class_shares that is its prior."""
        x, keep = windows(self.n_types, streams)
        cls = self.cls_of[np.concatenate(streams)]
        held = keep.sum(axis=1)
        first = np.cumsum(held) - held
        for _ in range(epochs):
            order = self.rng.permutation(len(x))
            for i in range(0, len(x), self.batch):
                self._step(x, keep, np.sort(order[i : i + self.batch]), held, first, cls, rows)
        self.targets += len(cls)

    def _step(self, x, keep, pick, held, first, cls, rows) -> None:
        grad: dict[str, np.ndarray] = {}
        # in parts that fit the processor's cache
        for some in np.split(pick, range(PART, len(pick), PART)):
            n = held[some]
            at = np.repeat(first[some] - (np.cumsum(n) - n), n) + np.arange(n.sum())
            _, g = gradients(self.net, x[some], keep[some], cls[at], self.class_shares[rows[at]])
            share = np.float32(n.sum() / held[pick].sum())
            grad = {k: w * share + grad[k] if grad else w * share for k, w in g.items()}
        self.steps = n = self.steps + 1
        lr = self.rate * min(1, n / 50)
        for k, g in grad.items():
            self.m[k] += 0.1 * (g - self.m[k])
            self.v[k] += 0.01 * (g * g - self.v[k])
            self.net[k] -= (lr * (self.m[k] / (1 - 0.9**n)) / (np.sqrt(self.v[k] / (1 - 0.99**n)) + 1e-6)).astype(np.float32)


def log_probabilities(net, n_types, streams, rows, cls_of, kind_of, class_shares, shares: np.ndarray, chunk: int = PART) -> tuple[np.ndarray, np.ndarray]:
    """Natural log probabilities at every type of the streams, one after the other: of the type among those of its kind, and of its kind.

    kind_of: 0 or 1 for each class; shares: each type's share among the successors that its row counts. Chunks are small enough for the processor's cache."""
    x, keep = windows(n_types, streams)
    cls = cls_of[np.concatenate(streams)]
    looked, of_kind = projected(net), np.stack([kind_of == 0, kind_of == 1], axis=1).astype(np.float32)
    logit, sums, at = np.empty(len(cls), np.float32), np.empty((len(cls), 2), np.float32), 0
    ends = np.cumsum(keep.sum(axis=1))
    for i in range(0, len(x), chunk):
        k, end = keep[i : i + chunk], int(ends[min(i + chunk, len(x)) - 1])
        h = flat(block(net, x[i : i + chunk], looked)[0])
        if end - at < k.size:
            h = h[k.ravel()]
        p, logits = head(net, h, np.take(class_shares, rows[at:end], axis=0))
        np.matmul(p, of_kind, out=sums[at:end])
        logit[at:end] = np.take(logits, np.arange(0, logits.size, CLASSES) + cls[at:end])
        at = end
    own = sums[np.arange(len(cls)), kind_of[cls]]
    return (logit - np.log(own)).astype(np.float64) + np.log(shares), np.log(own / sums.sum(axis=1)).astype(np.float64)
