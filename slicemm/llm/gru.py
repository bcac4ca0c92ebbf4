"""A gated recurrent language model in numpy with a class-factored softmax, and its truncated backpropagation.

Outputs are classes.  The first `classes` hold the most frequent words, each with a softmax over its words; the others are
open classes of all further words, told apart by their ending, in which a word's share is its smoothed frequency.  Sequences
run side by side, longest first, so those still running are a prefix of the batch and state is carried from window to window.
"""

from __future__ import annotations

import numpy as np

HIDDEN, CLASSES, PER_CLASS, OPEN = 16, 32, 64, 32
WORDS = CLASSES * PER_CLASS
NAMES = ("emb", "w", "u", "b", "cls", "cls_b", "word", "word_b")


def initial(class_log: np.ndarray, word_log: np.ndarray, seed: int = 3, hidden: int = HIDDEN) -> dict[str, np.ndarray]:
    """Weights that start as the unigram model: output biases are log frequencies."""
    rng = np.random.default_rng(seed)
    g = lambda *s: (rng.standard_normal(s) * 0.1).astype(np.float32)
    return {"emb": g(WORDS + OPEN, hidden), "w": g(hidden, 3 * hidden) * 3, "u": g(hidden, 3 * hidden) * 2, "b": np.zeros(3 * hidden, np.float32), "cls": g(hidden, CLASSES + OPEN), "cls_b": class_log.astype(np.float32), "word": g(CLASSES, hidden, PER_CLASS), "word_b": word_log.reshape(CLASSES, PER_CLASS).astype(np.float32)}


def flat(p: dict[str, np.ndarray]) -> np.ndarray:
    return np.concatenate([p[n].ravel() for n in NAMES]).astype(np.float64)


def shaped(x: np.ndarray, like: dict[str, np.ndarray]) -> dict[str, np.ndarray]:
    out, at = {}, 0
    for n in NAMES:
        out[n] = x[at : at + like[n].size].reshape(like[n].shape).astype(np.float32)
        at += like[n].size
    return out


def exponentials(x: np.ndarray, w: np.ndarray, bounded: bool, of: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """exp of x @ w, unnormalised, its row sums, and log-probabilities of one column of each row.  bounded: no exponential can
    overflow as it is, so the rows need not be shifted."""
    z = x @ w
    if not bounded:
        z -= z.max(1, keepdims=True)
    out = z[np.arange(len(of)), of]
    np.exp(z, out=z)
    total = z @ np.ones(z.shape[1], z.dtype)
    return z, total, out - np.log(total)


def sigmoid(z: np.ndarray) -> None:
    """In place, from -z; where the exponential overflows it is 0."""
    np.exp(z, out=z)
    z += 1
    np.reciprocal(z, out=z)


class Run:
    """Sequences of one batch: inputs (word or open class of the token before), and targets."""

    def __init__(self, tokens: np.ndarray, first: np.ndarray):
        """tokens: WORDS + OPEN numbers on end; first: start of each sequence, and the end."""
        size = np.diff(first)
        self.order = np.argsort(-size, kind="stable")
        self.size, self.begin, self.tokens = size[self.order], first[:-1][self.order], tokens
        self.longest = int(self.size[0]) if len(size) else 0

    def window(self, t: int, steps: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Numbers of sequences running at each step, inputs and targets of steps t..t+steps-1, step by step."""
        running = np.searchsorted(-self.size, -(np.arange(t, t + steps) + 1), "right")
        running = running[running > 0]
        at = np.concatenate([self.begin[:n] + t + k for k, n in enumerate(running)])
        before = self.tokens[np.maximum(at - 1, 0)]
        if t == 0:
            before[: running[0]] = END  # a text starts as if one had just ended
        return running, before, self.tokens[at]


END = 0  # the end of a text is the first word of the vocabulary


@np.errstate(over="ignore")
def forward(p: dict[str, np.ndarray], running: np.ndarray, before: np.ndarray, h: np.ndarray, keep: bool):
    """States after each step, on end; with keep, what backpropagation needs: gates, candidates and states before."""
    n, size = p["u"].shape[0], len(before)
    u = np.ascontiguousarray(p["u"].reshape(n, 3, n).swapaxes(0, 1))
    table = np.ascontiguousarray((p["emb"] @ p["w"] + p["b"]).reshape(-1, 3, n).swapaxes(0, 1))
    scale = np.array([-1, -1, -2], u.dtype)[:, None, None]  # tanh(x) is 2 * sigmoid(2 x) - 1
    u *= scale
    table *= scale
    gates = table.take(before, axis=1)
    states, prior, at = np.empty((size, n), np.float32), np.empty((size, n) if keep else (0, n), np.float32), 0
    for m in running:
        h = h[:m]
        zr, new, after = gates[:2, at : at + m], gates[2, at : at + m], states[at : at + m]
        zr += h @ u[:2]
        sigmoid(zr)
        z, r = zr
        new += (r * h) @ u[2]
        sigmoid(new)
        new *= 2
        new -= 1
        np.subtract(h, new, out=after)
        after *= z
        after += new
        if keep:
            prior[at : at + m] = h
        h = after
        at += m
    return states, h, (gates, prior)


BLOCK = 2048  # rows of a softmax at once: they stay in the cache


def outputs(p: dict[str, np.ndarray], states: np.ndarray, target: np.ndarray, grad: bool):
    """Log-probabilities of targets (in open classes: of the class); with grad, also gradients."""
    size, n = states.shape
    cls = np.where(target < WORDS, target // PER_CLASS, CLASSES + target - WORDS)
    order = np.argsort(cls.astype(np.int8), kind="stable")
    cls, word = cls[order], target[order] % PER_CLASS
    bounds = np.searchsorted(cls, np.arange(CLASSES + 1))
    s = np.ones((size, n + 1), states.dtype)  # the last column takes the biases
    s[:, :n] = states[order]
    most = np.abs(states).max(initial=1.0)
    safe = lambda w, b: float((most * np.abs(w).sum(-2) + np.abs(b)).max()) < 80
    logp, dh, g = np.zeros(size, p["cls"].dtype), None, None
    if grad:
        dh = np.zeros((size, n), p["cls"].dtype)
        g = {"cls": np.zeros_like(p["cls"]), "cls_b": np.zeros_like(p["cls_b"]), "word": np.zeros_like(p["word"]), "word_b": np.zeros_like(p["word_b"])}

    def layer(w, b, of, begin, end, bounded, gw, gb) -> None:
        both, back = np.concatenate([w, b[None]]), np.ascontiguousarray(w.T)
        for i in range(begin, end, BLOCK):
            j = min(i + BLOCK, end)
            q, total, lp = exponentials(s[i:j], both, bounded, of[i:j])
            logp[i:j] += lp
            if grad:
                q *= (1 / total)[:, None]
                q[np.arange(j - i), of[i:j]] -= 1
                both_g = s[i:j].T @ q
                gw += both_g[:n]
                gb += both_g[n]
                dh[i:j] += q @ back

    layer(p["cls"], p["cls_b"], cls, 0, size, safe(p["cls"], p["cls_b"]), *((g["cls"], g["cls_b"]) if grad else (None, None)))
    bounded = safe(p["word"], p["word_b"])
    for c in range(CLASSES):
        layer(p["word"][c], p["word_b"][c], word, bounds[c], bounds[c + 1], bounded, *((g["word"][c], g["word_b"][c]) if grad else (None, None)))
    back = np.empty_like(order)
    back[order] = np.arange(size)
    return logp[back], g, dh[back] if grad else None


def backward(p: dict[str, np.ndarray], running: np.ndarray, before: np.ndarray, saved: tuple, dh_out: np.ndarray, g: dict[str, np.ndarray]) -> dict[str, np.ndarray]:
    """dh_out is used up."""
    n, size = p["u"].shape[0], len(before)
    (z, r, new), prior = saved
    by_z, by_r, by_new = (prior - new) * z * (1 - z), prior * r * (1 - r), (1 - z) * (1 - new * new)
    uz, ur, un = (np.ascontiguousarray(p["u"][:, k * n : (k + 1) * n].T) for k in range(3))
    dx = np.empty((3, size, n), np.float32)
    dh, at = np.zeros((0, n), np.float32), size
    for m in running[::-1]:
        own = slice(at - m, at)
        at -= m
        d = dh_out[own]
        d[: len(dh)] += dh
        dz, dr, dn = dx[:, own]
        np.multiply(d, by_new[own], out=dn)
        drh = dn @ un
        np.multiply(d, by_z[own], out=dz)
        np.multiply(drh, by_r[own], out=dr)
        dh = d * z[own]
        drh *= r[own]
        dh += drh
        dh += dz @ uz
        dh += dr @ ur
    dx = dx.swapaxes(0, 1).reshape(size, 3 * n)
    gu = np.concatenate([prior.T @ dx[:, : 2 * n], (r * prior).T @ dx[:, 2 * n :]], 1)
    at = (before.astype(np.int64)[:, None] * n + np.arange(n)).ravel()
    of_emb = np.bincount(at, (dx @ p["w"].T).ravel(), p["emb"].size).reshape(-1, n).astype(dx.dtype)
    g |= {"u": gu, "b": dx.sum(0), "w": p["emb"][before].T @ dx, "emb": of_emb}
    return g


class Adam:
    """Adam on gradients that are gathered until they stand for enough tokens, lest one long text's end outweighs many."""

    def __init__(self, p: dict[str, np.ndarray], rate: float, least: int = 4096):
        self.m, self.v, self.t, self.rate = ({n: np.zeros_like(p[n]) for n in NAMES}, {n: np.zeros_like(p[n]) for n in NAMES}, 0, rate)
        self.least, self.held, self.tokens = least, None, 0

    def add(self, p: dict[str, np.ndarray], g: dict[str, np.ndarray], count: int) -> None:
        self.held = g if self.held is None else {n: self.held[n] + g[n] for n in NAMES}
        self.tokens += count
        if self.tokens >= self.least:
            self.step(p, self.held, self.tokens)
            self.held, self.tokens = None, 0

    def step(self, p: dict[str, np.ndarray], g: dict[str, np.ndarray], count: int) -> None:
        self.t += 1
        norm = np.sqrt(sum(float((x * x).sum()) for x in g.values())) / count
        scale = np.float32(min(1.0, 1.0 / max(norm, 1e-9)) / count)
        for n in NAMES:
            x = g[n] * scale
            self.m[n] += 0.1 * (x - self.m[n])
            self.v[n] += 0.01 * (x * x - self.v[n])
            p[n] -= np.float32(self.rate) * (self.m[n] / (1 - 0.9**self.t)) / (np.sqrt(self.v[n] / (1 - 0.99**self.t)) + 1e-4)


def learn(p: dict[str, np.ndarray], adam: Adam, run: Run, steps: int = 24) -> None:
    """One pass over the sequences: gradients of each window of `steps`, state carried on."""
    h = np.zeros((len(run.size), p["u"].shape[0]), np.float32)
    for t in range(0, run.longest, steps):
        running, before, target = run.window(t, steps)
        states, h, saved = forward(p, running, before, h, True)
        _, g, dh = outputs(p, states, target, True)
        adam.add(p, backward(p, running, before, saved, dh, g), len(target))


def log_probabilities(p: dict[str, np.ndarray], run: Run, rows: int = 1 << 15) -> np.ndarray:
    """Natural log-probability of each sequence's tokens up to open classes, in the order given."""
    h, out, t = np.zeros((len(run.size), p["u"].shape[0]), np.float32), np.zeros(len(run.size)), 0
    while t < run.longest:
        steps = max(1, min(512, rows // max(1, int(np.searchsorted(-run.size, -(t + 1), "right")))))
        running, before, target = run.window(t, steps)
        states, h, _ = forward(p, running, before, h, False)
        logp, _, _ = outputs(p, states, target, False)
        who = np.concatenate([np.arange(m) for m in running])
        out += np.bincount(who, logp, len(out))
        t += steps
    back = np.empty(len(out))
    back[run.order] = out
    return back
