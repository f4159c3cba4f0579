"""A character-level bidirectional LSTM with CRF transitions, in numpy: training, posteriors, best paths."""

from __future__ import annotations

import numpy as np

KINDS = ("email", "ip", "card", "phone")
#: Tags: 0 outside, then begin and inside of each kind.
TAGS = 1 + 2 * len(KINDS)
_PUNCT = " \n\t@.-+()[]/_:,;%&*#$|<>\"'!?=~{}\\^`"
_CODE = {c: 7 + k for k, c in enumerate(_PUNCT)}
#: Letters that make up the words at and dot keep codes of their own.
_OWN = {c: 7 + len(_PUNCT) + k for k, c in enumerate("atdo")}
SYMBOLS = 7 + len(_PUNCT) + len(_OWN)


def _classes() -> np.ndarray:
    """Codes by the first byte of a character: 1 zero, 2 other digit, 3 lower ASCII letter, 4 upper, 5 letter beyond ASCII,
    6 anything else; signs and the letters of "at" and "dot" have their own. 0 pads."""
    out = np.full(256, 6, np.uint8)
    out[48], out[49:58], out[97:123], out[65:91] = 1, 2, 3, 4
    out[0xC3:0xE2], out[0xE3:0xF0] = 5, 5
    for c, code in {**_CODE, **_OWN}.items():
        out[ord(c)] = code
    return out


_CLASS = _classes()


def encode_bytes(data: np.ndarray) -> np.ndarray:
    """Codes of the characters of UTF-8 bytes."""
    return np.take(_CLASS, data[data.view(np.int8) >= -64])


def encode(text: str) -> np.ndarray:
    return encode_bytes(np.frombuffer(text.encode("utf-8", "replace"), np.uint8))


def _allowed() -> tuple[np.ndarray, np.ndarray]:
    step = np.zeros((TAGS, TAGS), np.float32)
    first = np.zeros(TAGS, np.float32)
    for inside in range(2, TAGS, 2):
        first[inside] = -1e4
        for before in range(TAGS):
            if before not in (inside, inside - 1):
                step[before, inside] = -1e4
    return step, first


_STEP, _FIRST = _allowed()


def _sigmoid(x: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-x))


class Tagger:
    def __init__(self, embed: int = 10, hidden: int = 10, seed: int = 7) -> None:
        r = np.random.default_rng(seed)
        u = lambda *s: (r.uniform(-1, 1, s) / np.sqrt(s[0])).astype(np.float32)
        self.h = hidden
        self.p = {"E": u(SYMBOLS, embed) * 3, "O": u(2 * hidden, TAGS), "o": np.zeros(TAGS, np.float32), "T": np.zeros((TAGS, TAGS), np.float32)}
        for d in "fb":
            self.p |= {f"W{d}": u(embed, 4 * hidden), f"U{d}": u(hidden, 4 * hidden), f"c{d}": np.repeat(np.array([0, 1, 0, 0], np.float32), hidden)}

    def _lstm(self, x: np.ndarray, d: str, keep: bool) -> tuple[np.ndarray, list]:
        n, steps, _ = x.shape
        k, u = self.h, self.p[f"U{d}"]
        pre = x @ self.p[f"W{d}"] + self.p[f"c{d}"]
        out, h, c, saved = np.empty((n, steps, k), x.dtype), np.zeros((n, k), x.dtype), np.zeros((n, k), x.dtype), []
        for t in range(steps):
            z = pre[:, t] + h @ u
            s = _sigmoid(z[:, : 3 * k])
            i, f, o, g = s[:, :k], s[:, k : 2 * k], s[:, 2 * k :], np.tanh(z[:, 3 * k :])
            last, c = c, f * c + i * g
            tc = np.tanh(c)
            if keep:
                saved.append((i, f, o, g, last, tc, h))
            h = o * tc
            out[:, t] = h
        return out, saved

    def _lstm_back(self, x: np.ndarray, d: str, saved: list, dout: np.ndarray, grad: dict) -> np.ndarray:
        n, steps, _ = x.shape
        u, dz = self.p[f"U{d}"], np.empty((n, steps, 4 * self.h), x.dtype)
        dh, dc = np.zeros((n, self.h), x.dtype), np.zeros((n, self.h), x.dtype)
        for t in reversed(range(steps)):
            i, f, o, g, last, tc, before = saved[t]
            dh = dh + dout[:, t]
            dc = dc + dh * o * (1 - tc * tc)
            dz[:, t] = np.concatenate([dc * g * i * (1 - i), dc * last * f * (1 - f), dh * tc * o * (1 - o), dc * i * (1 - g * g)], axis=1)
            grad[f"U{d}"] += before.T @ dz[:, t]
            dh, dc = dz[:, t] @ u.T, dc * f
        flat = dz.reshape(-1, 4 * self.h)
        grad[f"W{d}"] += x.reshape(-1, x.shape[2]).T @ flat
        grad[f"c{d}"] += flat.sum(axis=0)
        return dz @ self.p[f"W{d}"].T

    def emissions(self, ids: np.ndarray, keep: bool = False) -> tuple[np.ndarray, tuple]:
        x = self.p["E"][ids]
        f, sf = self._lstm(x, "f", keep)
        b, sb = self._lstm(x[:, ::-1], "b", keep)
        both = np.concatenate([f, b[:, ::-1]], axis=2)
        return both @ self.p["O"] + self.p["o"], (x, both, sf, sb)

    def sums(self, e: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """Forward and backward sums over tag paths, those that follow a step with its own emission (all steps x windows x
        tags), and the log of the total of all paths. Each step's forward sums are scaled to one, and the backward ones
        so that both multiply to posteriors."""
        e = e.transpose(1, 0, 2).astype(np.float64)
        top = e.max(axis=2, keepdims=True)
        x, move = np.exp(e - top), np.exp(self.p["T"].astype(np.float64) + _STEP)
        a, b, total = np.empty_like(x), np.ones_like(x), top.sum(axis=(0, 2))
        for t in range(len(x)):
            np.multiply(a[t - 1] @ move if t else np.exp(_FIRST), x[t], out=a[t])
            scale = np.maximum(a[t].sum(axis=1, keepdims=True), 1e-300)
            a[t] /= scale
            x[t] /= scale
            total += np.log(scale[:, 0])
        for t in reversed(range(len(x) - 1)):
            x[t + 1] *= b[t + 1]
            np.matmul(x[t + 1], move.T, out=b[t])
        return a, b, x, total

    def step(self, ids: np.ndarray, tags: np.ndarray) -> tuple[float, dict]:
        e, (x, both, sf, sb) = self.emissions(ids, True)
        n, steps, k = e.shape
        a, b, after, z = self.sums(e)
        mark = np.eye(k, dtype=e.dtype)[tags]
        post = (a * b).transpose(1, 0, 2)
        gold = (e * mark).sum() + self.p["T"][tags[:, :-1], tags[:, 1:]].sum()
        grad = {name: np.zeros_like(v) for name, v in self.p.items()}
        pair = np.exp(self.p["T"] + _STEP) * (a[:-1].reshape(-1, k).T @ after[1:].reshape(-1, k))
        grad["T"] = pair - mark[:, :-1].reshape(-1, k).T @ mark[:, 1:].reshape(-1, k)
        de = (post - mark).astype(e.dtype)
        grad["O"], grad["o"] = both.reshape(-1, 2 * self.h).T @ de.reshape(-1, k), de.sum(axis=(0, 1))
        dboth = de @ self.p["O"].T
        dx = self._lstm_back(x, "f", sf, dboth[:, :, : self.h], grad)
        dx = dx + self._lstm_back(x[:, ::-1], "b", sb, dboth[:, ::-1, self.h :], grad)[:, ::-1]
        np.add.at(grad["E"], ids, dx)
        return float(z.sum() - gold) / n, {name: g / n for name, g in grad.items()}

    def fit(self, ids: np.ndarray, tags: np.ndarray, epochs: int = 24, batch: int = 64, rate: float = 0.02, seed: int = 11) -> list[float]:
        """Trains in double precision and rounds the weights at the end, so that processors that add in another order give the same."""
        r, m, v, t, losses = np.random.default_rng(seed), {}, {}, 0, []
        self.p = {name: w.astype(np.float64) for name, w in self.p.items()}
        for epoch in range(epochs):
            total, order = 0.0, r.permutation(len(ids))
            for at in range(0, len(ids), batch):
                rows = order[at : at + batch]
                loss, grad = self.step(ids[rows], tags[rows])
                total += loss * len(rows)
                norm = np.sqrt(sum(float((g * g).sum()) for g in grad.values()))
                t += 1
                lr = rate * (1 - epoch / epochs) + 1e-3
                for name, g in grad.items():
                    g = g * min(1.0, 5.0 / (norm + 1e-9))
                    m[name] = 0.9 * m.get(name, 0) + 0.1 * g
                    v[name] = 0.999 * v.get(name, 0) + 0.001 * g * g
                    self.p[name] = self.p[name] - lr * (m[name] / (1 - 0.9**t)) / (np.sqrt(v[name] / (1 - 0.999**t)) + 1e-8)
            losses.append(total / len(ids))
        self.p = {name: w.astype(np.float32) for name, w in self.p.items()}
        return losses

    def decode(self, ids: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Best tag paths and the posterior of each of their tags."""
        return self.decoded(self.emissions(ids)[0])

    def decoded(self, e: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The same from emissions (windows x steps x tags)."""
        a, b, *_ = self.sums(e)
        n, steps, k = e.shape
        move, best, back = self.p["T"] + _STEP, e[:, 0] + _FIRST, np.empty((n, steps, k), np.int8)
        for t in range(1, steps):
            s = best[:, :, None] + move
            back[:, t] = s.argmax(axis=1)
            best = s.max(axis=1) + e[:, t]
        path = np.empty((n, steps), np.int64)
        path[:, -1] = best.argmax(axis=1)
        for t in reversed(range(1, steps)):
            path[:, t - 1] = back[np.arange(n), t, path[:, t]]
        return path, np.take_along_axis((a * b).transpose(1, 0, 2), path[:, :, None], 2)[:, :, 0]

    def _columns(self, d: str) -> tuple[np.ndarray, np.ndarray]:
        """Input table for pairs of windows (two floats a place, read as one number) and recurrent weights with one column a
        window; the three gates' rows are halved, as sigmoid(x) = (1 + tanh(x / 2)) / 2."""
        half = np.ones((4 * self.h, 1), np.float32)
        half[: 3 * self.h] = 0.5
        table = (self.p["E"] @ self.p[f"W{d}"] + self.p[f"c{d}"]).T * half
        pairs = np.stack([np.repeat(table, SYMBOLS, axis=1), np.tile(table, SYMBOLS)], axis=2).astype(np.float32)
        return pairs.view(np.complex64)[:, :, 0], np.ascontiguousarray(self.p[f"U{d}"].T * half * 0.5)

    def _sweep(self, pairs: np.ndarray, d: str, out: np.ndarray) -> None:
        """Sets out (steps x tags x windows) to each step's share of the emissions in the direction "b", or adds that of "f".
        Windows are taken two by two: one code of `pairs` (steps x half the windows) is that of both."""
        k, n = self.h, 2 * pairs.shape[1]
        table, u = self._columns(d)
        share = np.ascontiguousarray((self.p["O"][:k] if d == "f" else self.p["O"][k:]).T * 0.5)
        if d == "b":
            share = np.column_stack([share, self.p["o"]])  # the last row of h is one
        z, r = np.empty((4 * k, n), np.float32), np.empty((4 * k, n), np.float32)
        h1 = np.concatenate([np.zeros((k, n), np.float32), np.ones((1, n), np.float32)])
        h, c, x, e = h1[:k], np.zeros((k, n), np.float32), np.empty((k, n), np.float32), np.empty((TAGS, n), np.float32)
        i, f, o, g, gates = z[:k], z[k : 2 * k], z[2 * k : 3 * k], z[3 * k :], z[: 3 * k]
        both = z.view(np.complex64)
        for t in range(len(pairs)) if d == "f" else reversed(range(len(pairs))):
            np.take(table, pairs[t], axis=1, out=both, mode="clip")
            np.matmul(u, h, out=r)
            z += r
            np.tanh(z, out=z)
            gates += 1
            c *= f
            np.multiply(i, g, out=x)
            c += x
            c *= 0.5
            np.tanh(c, out=x)
            np.multiply(o, x, out=h)  # twice the output; u and share are halved for it
            if d == "b":
                np.matmul(share, h1, out=out[t])
            else:
                np.matmul(share, h, out=e)
                out[t] += e

    def stirred(self, codes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Which columns of codes (steps x windows) have a best tag path other than "outside" throughout, and the emissions of
        these windows (windows x steps x tags)."""
        maybe, e = self.suspected(codes)
        hot = self.beaten(e)
        return maybe[hot], e[hot]

    def suspected(self, codes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The same of all columns that a bound does not clear; `beaten` tells which of them have such a path."""
        steps, n = codes.shape
        if n % 2:
            codes = np.column_stack([codes, np.zeros(steps, codes.dtype)])
        pairs = codes[:, 0::2].astype(np.intp) * SYMBOLS + codes[:, 1::2]
        e = np.empty((steps, TAGS, codes.shape[1]), np.float32)
        self._sweep(pairs, "b", e)
        self._sweep(pairs, "f", e)
        maybe = np.flatnonzero(self._doubtful(e)[:n])
        return maybe, np.take(e, maybe, axis=2).transpose(2, 0, 1)

    def _doubtful(self, e: np.ndarray, margin: float = 0.1) -> np.ndarray:
        """Windows in which some path may beat the one outside throughout, told by a bound: the best lead of any path over that
        one where all kinds count as one, with the best emission and transition among them at each step. Where it stays
        below -margin, which is far more than rounding adds up to, no path of the window wins."""
        move, n = self.p["T"] + _STEP, e.shape[2]
        gain = (move[:, 1:].max(axis=0) - move[0, 0])[:, None].astype(np.float32)
        out = np.float32(move[1:, 0].max() - move[0, 0])
        x, begin, inside = np.empty((TAGS - 1, n), np.float32), np.empty(n, np.float32), np.empty(n, np.float32)
        lead, gone = np.maximum.reduce(e[0, 1::2], axis=0) - e[0, 0], np.full(n, -np.inf, np.float32)  # still within a span, and out again
        for t in range(1, len(e)):
            np.add(e[t, 1:], gain, out=x)
            np.maximum.reduce(x[0::2], axis=0, out=begin)
            np.maximum.reduce(x[1::2], axis=0, out=inside)
            inside += lead
            begin += np.maximum(lead, 0)
            lead += out
            np.maximum(gone, lead, out=gone)
            np.maximum(begin, inside, out=lead)
            lead -= e[t, 0]
        return np.maximum(gone, lead) > -margin

    def beaten(self, e: np.ndarray) -> np.ndarray:
        """Places of the windows (emissions windows x steps x tags) whose best path is not the one outside throughout."""
        e = np.ascontiguousarray(e.transpose(1, 2, 0))
        steps, _, n = e.shape
        move, into = self.p["T"], [0, *range(1, TAGS, 2)]
        wide = [np.ascontiguousarray(move[:, [j]]) for j in into]
        begun, within = move[range(1, TAGS, 2), range(2, TAGS, 2)][:, None], move[range(2, TAGS, 2), range(2, TAGS, 2)][:, None]
        best, new = e[0] + _FIRST[:, None], np.empty((TAGS, n), np.float32)
        x, y, z = np.empty((TAGS, n), np.float32), np.empty((len(into), n), np.float32), np.empty((len(KINDS), n), np.float32)
        quiet = best[0].copy()
        for t in range(1, steps):
            for w, into_one in zip(wide, y, strict=True):
                np.add(best, w, out=x)
                np.maximum.reduce(x, axis=0, out=into_one)
            new[0], new[1::2] = y[0], y[1:]
            np.add(best[1::2], begun, out=new[2::2])
            np.add(best[2::2], within, out=z)
            np.maximum(new[2::2], z, out=new[2::2])
            new += e[t]
            quiet += move[0, 0]
            quiet += e[t, 0]
            best, new = new, best
        return np.flatnonzero(best.max(axis=0) > quiet)
