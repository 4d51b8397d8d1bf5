"""A gated recurrent language model in numpy: class-factored output, truncated backpropagation, state carried from window to window."""

from __future__ import annotations

import heapq

import numpy as np

#: Words with outputs of their own (the last two are the end of a text and any other word), classes, hidden units, steps of a window, texts side by side.
WORDS, CLASS_SIZE = 4096, 64
HIDDEN = 16
STEPS, LANES = 20, 256
RATE = 1e-2

END, OTHER = WORDS - 2, WORDS - 1


def start(freq: np.ndarray, seed: int = 11) -> dict[str, np.ndarray]:
    """Parameters whose output is the words' smoothed relative frequencies to begin with; `freq` has WORDS counts."""
    rng = np.random.Generator(np.random.PCG64(seed))
    f32 = lambda *shape, scale: (rng.standard_normal(shape) * scale).astype(np.float32)
    p = (freq + 0.5) / (freq + 0.5).sum()
    classes = p.reshape(-1, CLASS_SIZE)
    mass = classes.sum(axis=1)
    h = HIDDEN
    return {
        "embed": f32(WORDS, h, scale=0.3),
        "in": f32(h, 3 * h, scale=h**-0.5),
        "rec": f32(h, 3 * h, scale=h**-0.5),
        "bias": np.zeros(3 * h, dtype=np.float32),
        "class": f32(h, len(mass), scale=0.05),
        "class_bias": np.log(mass).astype(np.float32),
        "word": f32(len(mass), h, CLASS_SIZE, scale=0.05),
        "word_bias": np.log(classes / mass[:, None]).astype(np.float32),
    }


def packed(params: dict[str, np.ndarray]) -> np.ndarray:
    return np.concatenate([params[k].ravel() for k in sorted(params)])


def unpacked(flat: np.ndarray, like: dict[str, np.ndarray]) -> dict[str, np.ndarray]:
    out, at = {}, 0
    for k in sorted(like):
        n = like[k].size
        out[k] = flat[at : at + n].reshape(like[k].shape).astype(np.float32)
        at += n
    return out


def forward(p: dict, ids: np.ndarray, fresh: np.ndarray, h: np.ndarray, keep: bool = False):
    """States after each step: ids and fresh (a text begins here) are (steps, lanes). Within, lanes are columns, so that gates are whole rows; so are they in what is kept:
    the states before, the gates and the candidates' recurrent part, of all steps."""
    t, b = ids.shape
    n = HIDDEN
    words = p["embed"][ids.ravel()].reshape(t, b, n)
    into, rec, bias = p["in"].T.copy(), p["rec"].T.copy(), p["bias"][:, None].copy()
    for x in (into, rec, bias):  # a sigmoid is 1 / (1 + exp(-x))
        x[: 2 * n] *= -1
    gates = np.matmul(into, words.transpose(0, 2, 1))
    gates += bias
    gh = np.empty((t if keep else 1, 3 * n, b), dtype=gates.dtype)
    before = np.empty((t if keep else 0, n, b), dtype=gates.dtype)
    states = np.empty((t, n, b), dtype=gates.dtype)
    h = np.ascontiguousarray(h.T)
    begins = fresh.any(axis=1).tolist()
    for i in range(t):
        if begins[i]:
            h = np.where(fresh[i], np.float32(0), h)
        g, from_h, now = gates[i], gh[i if keep else 0], states[i]
        np.matmul(rec, h, out=from_h)
        zr, c = g[: 2 * n], g[2 * n :]
        zr += from_h[: 2 * n]
        with np.errstate(over="ignore"):
            np.exp(zr, out=zr)
        zr += 1
        np.reciprocal(zr, out=zr)
        np.multiply(zr[n:], from_h[2 * n :], out=now)
        c += now
        np.tanh(c, out=c)
        if keep:
            before[i] = h
        np.subtract(h, c, out=now)
        now *= zr[:n]
        now += c
        h = now
    return states.transpose(0, 2, 1), np.ascontiguousarray(h.T), (before, gates, gh[:, 2 * n :])


def exponentials(x: np.ndarray, bounded: bool) -> np.ndarray:
    """exp of the rows in place, shifted by their maxima unless the logits are known to be small, and the shifts (0 if none)."""
    shift = np.float32(0)
    if not bounded:
        shift = x.max(axis=1)
        x -= shift[:, None]
    np.exp(x, out=x)
    return shift


def is_bounded(weights: np.ndarray, bias: np.ndarray) -> bool:
    """Whether no logit can leave the range in which single precision adds exponentials up without a shift (states lie between -1 and 1)."""
    return bool((np.abs(weights).sum(axis=-2) + np.abs(bias)).max() < 60)


def by_class(targets: np.ndarray):
    """Order of the rows by their target's class, and (class, from, to) runs."""
    cls = (targets // CLASS_SIZE).astype(np.uint8)
    order = np.argsort(cls, kind="stable")
    edges = np.concatenate([[0], np.cumsum(np.bincount(cls, minlength=WORDS // CLASS_SIZE))])
    return order, [(c, int(edges[c]), int(edges[c + 1])) for c in np.flatnonzero(np.diff(edges)).tolist()]


def _with_bias(p: dict) -> tuple[np.ndarray, np.ndarray]:
    """Weights of the classes, and of the words within each, with the biases as a last row."""
    return np.concatenate([p["class"], p["class_bias"][None]]), np.concatenate([p["word"], p["word_bias"][:, None]], axis=1)


def _inputs(states: np.ndarray, order: np.ndarray) -> np.ndarray:
    """The states in the given order, with a one at their ends."""
    out = np.ones((len(order), states.shape[1] + 1), dtype=states.dtype)
    np.take(states, order, axis=0, out=out[:, :-1])
    return out


def log_likelihood(p: dict, states: np.ndarray, targets: np.ndarray) -> np.ndarray:
    """Natural logarithm of each target's probability: its class's times its own within the class."""
    order, runs = by_class(targets)
    y = targets[order]
    x, at = _inputs(states, order), np.arange(len(order))
    class_w, word_w = _with_bias(p)
    ones = np.ones(CLASS_SIZE, dtype=x.dtype)
    logits = x @ class_w
    ll = logits[at, y // CLASS_SIZE]
    shift = exponentials(logits, is_bounded(p["class"], p["class_bias"]))
    ll -= np.log(logits @ np.ones(logits.shape[1], dtype=x.dtype)) + shift
    inner = np.empty((len(order), CLASS_SIZE), dtype=np.result_type(x, word_w))
    for c, a, b in runs:
        np.matmul(x[a:b], word_w[c], out=inner[a:b])
    ll += inner[at, y % CLASS_SIZE]
    shift = exponentials(inner, is_bounded(p["word"], p["word_bias"]))
    ll -= np.log(inner @ ones) + shift
    out = np.empty_like(ll)
    out[order] = ll
    return out


def gradients(p: dict, ids, fresh, targets, live, h):
    """Gradients of the mean loss over a window (truncated: nothing flows into the window before), and the state that the next one starts from."""
    t, b = ids.shape
    n = HIDDEN
    states, last, saved = forward(p, ids, fresh, h, keep=True)
    flat = states.reshape(-1, n)
    rows = np.flatnonzero(live.ravel())
    y = targets.ravel()[rows]
    order, runs = by_class(y)
    rows, y = rows[order], y[order]
    s, at = _inputs(flat, rows), np.arange(len(rows))
    scale = np.float32(1.0 / max(len(rows), 1))
    g = {k: None for k in p}
    class_w, word_w = _with_bias(p)
    d = s @ class_w
    exponentials(d, is_bounded(p["class"], p["class_bias"]))
    d *= (scale / (d @ np.ones(d.shape[1], dtype=d.dtype)))[:, None]
    d[at, y // CLASS_SIZE] -= scale
    both = s.T @ d
    g["class"], g["class_bias"] = both[:-1], both[-1]
    ds = d @ p["class"].T
    w = np.empty((len(rows), CLASS_SIZE), dtype=np.result_type(s, word_w))
    for c, a, e in runs:
        np.matmul(s[a:e], word_w[c], out=w[a:e])
    exponentials(w, is_bounded(p["word"], p["word_bias"]))
    w *= (scale / (w @ np.ones(CLASS_SIZE, dtype=w.dtype)))[:, None]
    w[at, y % CLASS_SIZE] -= scale
    both = np.zeros_like(word_w)
    for c, a, e in runs:
        np.matmul(s[a:e].T, w[a:e], out=both[c])
        ds[a:e] += w[a:e] @ p["word"][c].T
    g["word"], g["word_bias"] = both[:, :-1], both[:, -1]
    dstates = np.zeros_like(flat)
    dstates[rows] = ds
    dstates = np.ascontiguousarray(dstates.reshape(t, b, n).transpose(0, 2, 1))
    before, gates, ghn = saved
    z, r, c = gates[:, :n], gates[:, n : 2 * n], gates[:, 2 * n :]
    rest = 1 - z
    to_z = (before - c) * z * rest
    to_c = (1 - c * c) * rest
    to_r = (1 - r) * ghn
    dgh = np.empty((t, 3 * n, b), dtype=np.float32)
    dgc = np.empty((t, n, b), dtype=np.float32)
    back = np.zeros((n, b), dtype=np.float32)
    begins = fresh.any(axis=1).tolist()
    for i in range(t - 1, -1, -1):
        dh, d, dc = dstates[i], dgh[i], dgc[i]
        dh += back
        np.multiply(dh, to_z[i], out=d[:n])
        np.multiply(dh, to_c[i], out=dc)
        np.multiply(dc, r[i], out=d[2 * n :])
        np.multiply(d[2 * n :], to_r[i], out=d[n : 2 * n])
        back = p["rec"] @ d
        dh *= z[i]
        back += dh
        if begins[i]:
            back[:, fresh[i]] = 0
    g["rec"] = np.matmul(before, dgh.transpose(0, 2, 1)).sum(axis=0)
    flat_g = np.empty((t, b, 3 * n), dtype=np.float32)
    flat_g[:, :, : 2 * n], flat_g[:, :, 2 * n :] = dgh[:, : 2 * n].transpose(0, 2, 1), dgc.transpose(0, 2, 1)
    flat_g = flat_g.reshape(-1, 3 * n)
    words = ids.ravel()
    g["in"] = p["embed"][words].T @ flat_g
    g["bias"] = flat_g.sum(axis=0)
    de = flat_g @ p["in"].T
    order = np.argsort(words.astype(np.uint16), kind="stable")
    seen, first = np.unique(words[order], return_index=True)
    g["embed"] = (seen, np.add.reduceat(de[order], first, axis=0))
    return g, last


class Adam:
    """Adaptive steps; embeddings are updated only where a window has the word."""

    def __init__(self, params: dict, rate: float = RATE):
        self.m = {k: np.zeros_like(v) for k, v in params.items()}
        self.v = {k: np.zeros_like(v) for k, v in params.items()}
        self.rate, self.t = rate, 0

    def step(self, params: dict, grads: dict) -> None:
        self.t += 1
        fix = np.float32(self.rate * np.sqrt(1 - 0.999**self.t) / (1 - 0.9**self.t))
        for k, g in grads.items():
            at: object = slice(None)
            if isinstance(g, tuple):
                at, g = g
            m, v = self.m[k][at], self.v[k][at]
            m *= np.float32(0.9)
            m += np.float32(0.1) * g
            v *= np.float32(0.999)
            v += np.float32(0.001) * g * g
            self.m[k][at], self.v[k][at] = m, v
            change = np.sqrt(v)
            change += np.float32(1e-8)
            np.divide(m, change, out=change)
            change *= fix
            params[k][at] -= change


def lanes_of(lengths: np.ndarray, lanes: int) -> list[list[int]]:
    """Texts dealt to lanes, the longest first, each to the lane with least so far; lanes come out in descending order of their totals."""
    heap = [(0, i) for i in range(min(lanes, max(len(lengths), 1)))]
    held: list[list[int]] = [[] for _ in heap]
    for i in np.argsort(-lengths, kind="stable").tolist():
        total, lane = heapq.heappop(heap)
        held[lane].append(i)
        heapq.heappush(heap, (total + int(lengths[i]), lane))
    totals = {lane: total for total, lane in heap}
    return [held[k] for k in sorted(range(len(held)), key=lambda k: -totals[k])]


def grid(texts: list[np.ndarray], lanes: int, before: list[int] | None = None):
    """(ids, fresh, targets, live, place): texts laid end to end in lanes, (steps, lanes) each. The input before a text's first word is END, or what `before` says; place is the text's index."""
    dealt = lanes_of(np.array([len(t) for t in texts], dtype=np.int64), lanes)
    tall = max((sum(len(texts[i]) for i in lane) for lane in dealt), default=0)
    targets = np.zeros((tall, len(dealt)), dtype=np.int32)
    ids = np.full((tall, len(dealt)), END, dtype=np.int32)
    fresh = np.zeros((tall, len(dealt)), dtype=bool)
    place = np.full((tall, len(dealt)), -1, dtype=np.int32)
    for k, lane in enumerate(dealt):
        at = 0
        for i in lane:
            n = len(texts[i])
            if n:
                targets[at : at + n, k] = texts[i]
                ids[at + 1 : at + n, k] = texts[i][:-1]
                fresh[at, k] = True
                if before is not None:
                    ids[at, k] = before[i]
                place[at : at + n, k] = i
                at += n
    return ids, fresh, targets, place >= 0, place


def lanes_now(optimiser: Adam) -> int:
    """Few texts side by side at first, so that small corpora get enough steps."""
    return min(LANES, 32 << sum(optimiser.t >= t for t in (60, 150, 300)))


def train(params: dict, texts: list[np.ndarray], optimiser: Adam, before: list[int] | None = None) -> int:
    """One pass over the texts, window by window."""
    ids, fresh, targets, live, _ = grid(texts, lanes_now(optimiser), before)
    h = np.zeros((ids.shape[1], HIDDEN), dtype=np.float32)
    for first in range(0, len(ids), STEPS):
        part = slice(first, first + STEPS)
        wide = int(live[first].sum())  # lanes are in descending order of length
        g, last = gradients(params, ids[part, :wide], fresh[part, :wide], targets[part, :wide], live[part, :wide], h[:wide])
        h = last
        optimiser.step(params, g)
    return int(live.sum())


def score(params: dict, texts: list[np.ndarray]) -> np.ndarray:
    """Natural log-likelihood of each whole text, with the state carried through all its windows."""
    ids, fresh, targets, live, place = grid(texts, LANES)
    h = np.zeros((ids.shape[1], HIDDEN), dtype=np.float32)
    out = np.zeros(len(texts))
    for first in range(0, len(ids), STEPS):
        part = slice(first, first + STEPS)
        wide = int(live[first].sum())
        states, h, _ = forward(params, ids[part, :wide], fresh[part, :wide], h[:wide])
        rows = np.flatnonzero(live[part, :wide].ravel())
        ll = log_likelihood(params, states.reshape(-1, HIDDEN)[rows], targets[part, :wide].ravel()[rows])
        out += np.bincount(place[part, :wide].ravel()[rows], weights=ll, minlength=len(texts))
    return out
