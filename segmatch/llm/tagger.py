"""A character-level bidirectional LSTM with CRF transitions, in numpy."""

from __future__ import annotations

import numpy as np

#: Character classes: each of these characters has its own, then lower, upper, digit, white space, other ASCII, non-ASCII; 0 is padding.
_OWN = "@.-+()_%/:#[]\n "
CLASSES = len(_OWN) + 7
AT_SIGN, DIGIT = 1, len(_OWN) + 3


def _class_table() -> np.ndarray:
    t = np.full(129, len(_OWN) + 5, dtype=np.uint8)
    for c in range(128):
        ch = chr(c)
        if ch in _OWN:
            t[c] = 1 + _OWN.index(ch)
        elif ch.islower():
            t[c] = len(_OWN) + 1
        elif ch.isupper():
            t[c] = len(_OWN) + 2
        elif ch.isdigit():
            t[c] = DIGIT
        elif ch.isspace():
            t[c] = len(_OWN) + 4
    t[128] = len(_OWN) + 6
    return t


_TABLE = _class_table()


def classes(text: str) -> np.ndarray:
    return _TABLE[np.minimum(np.frombuffer(text.encode("utf-32-le", "surrogatepass"), dtype="<u4"), 128)]


def _sigmoid(x: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-x))


def _lse(x: np.ndarray, axis: int) -> np.ndarray:
    m = x.max(axis=axis, keepdims=True)
    return (m + np.log(np.exp(x - m).sum(axis=axis, keepdims=True))).squeeze(axis)


class Tagger:
    """Tags 0 (outside), 2k+1 (first of kind k) and 2k+2 (further of kind k)."""

    def __init__(self, kinds: int, embed: int = 8, hidden: int = 16, seed: int = 5):
        rng = np.random.default_rng(seed)
        k = self.tags = 2 * kinds + 1
        self.hidden = hidden

        def init(*shape: int) -> np.ndarray:
            return (rng.normal(size=shape) / np.sqrt(shape[-2] if len(shape) > 1 else 1)).astype(np.float32)

        self.p = {
            "embed": init(CLASSES, embed) * 2,
            "cell": init(2, embed + hidden, 4 * hidden),
            "bias": np.zeros((2, 4 * hidden), np.float32),
            "out": init(2 * hidden, k),
            "out_bias": np.zeros(k, np.float32),
            "move": np.zeros((k, k), np.float32),
            "first": np.zeros(k, np.float32),
        }
        self.p["bias"][:, hidden : 2 * hidden] = 1
        legal = np.zeros((k, k), bool)
        for to in range(k):
            legal[:, to] = True if to % 2 or to == 0 else False
            if to and to % 2 == 0:
                legal[to - 1, to] = legal[to, to] = True
        self.legal = np.where(legal, 0, -1e4).astype(np.float32)
        self.legal_first = np.array([0 if t == 0 or t % 2 else -1e4 for t in range(k)], np.float32)

    def _run(self, x: np.ndarray, keep: bool) -> tuple[np.ndarray, list]:
        p, h_n = self.p, self.hidden
        b, t = x.shape
        e = p["embed"][x]
        both = np.stack([e, e[:, ::-1]])
        h = np.zeros((2, b, h_n), np.float32)
        c = np.zeros_like(h)
        hs = np.empty((t, 2, b, h_n), np.float32)
        tape = []
        for i in range(t):
            u = np.concatenate([both[:, :, i], h], axis=2)
            z = np.matmul(u, p["cell"]) + p["bias"][:, None]
            s = _sigmoid(z[:, :, : 3 * h_n])
            g = np.tanh(z[:, :, 3 * h_n :])
            c_new = s[:, :, h_n : 2 * h_n] * c + s[:, :, :h_n] * g
            tc = np.tanh(c_new)
            h = s[:, :, 2 * h_n :] * tc
            if keep:
                tape.append((u, s, g, c, tc))
            c = c_new
            hs[i] = h
        states = np.concatenate([hs[:, 0], hs[::-1, 1]], axis=2)  # t x b x 2h
        return states, tape

    def emissions(self, x: np.ndarray) -> np.ndarray:
        """Scores of each tag (t x b x tag); states are not kept, so windows of any width take little memory."""
        p, h_n = self.p, self.hidden
        b, t = x.shape
        out = np.empty((t, b, self.tags), np.float32)
        out[:] = p["out_bias"]
        h = np.zeros((2, b, h_n), np.float32)
        c = np.zeros_like(h)
        sides = p["out"].reshape(2, h_n, self.tags)
        for i in range(t):
            e = p["embed"][np.stack([x[:, i], x[:, t - 1 - i]])]
            z = np.matmul(np.concatenate([e, h], axis=2), p["cell"]) + p["bias"][:, None]
            s = _sigmoid(z[:, :, : 3 * h_n])
            c = s[:, :, h_n : 2 * h_n] * c + s[:, :, :h_n] * np.tanh(z[:, :, 3 * h_n :])
            h = s[:, :, 2 * h_n :] * np.tanh(c)
            scores = np.matmul(h, sides)
            out[i] += scores[0]
            out[t - 1 - i] += scores[1]
        return out

    def decode(self, x: np.ndarray) -> np.ndarray:
        """Best legal tag sequence of each row (b x t)."""
        em = self.emissions(x)
        move = self.p["move"] + self.legal
        t, b, k = em.shape
        best = em[0] + self.p["first"] + self.legal_first
        back = np.empty((t, b, k), np.uint8)
        for i in range(1, t):
            via = best[:, :, None] + move[None]
            back[i] = via.argmax(axis=1)
            best = via.max(axis=1) + em[i]
        out = np.empty((b, t), np.uint8)
        out[:, -1] = best.argmax(axis=1)
        for i in range(t - 1, 0, -1):
            out[:, i - 1] = back[i][np.arange(b), out[:, i]]
        return out

    def loss(self, x: np.ndarray, y: np.ndarray) -> tuple[float, dict[str, np.ndarray]]:
        """Mean negative log-likelihood and its gradients."""
        p, h_n = self.p, self.hidden
        b, t = x.shape
        states, tape = self._run(x, True)
        em = states @ p["out"] + p["out_bias"]
        move = p["move"] + self.legal
        alpha, beta = np.empty_like(em), np.zeros_like(em)
        alpha[0] = em[0] + p["first"] + self.legal_first
        for i in range(1, t):
            alpha[i] = em[i] + _lse(alpha[i - 1][:, :, None] + move[None], 1)
        for i in range(t - 2, -1, -1):
            beta[i] = _lse(move[None] + (em[i + 1] + beta[i + 1])[:, None, :], 2)
        norm = _lse(alpha[-1], 1)
        rows = np.arange(b)
        gold = alpha[0][rows, y[:, 0]].copy()
        d_em = np.exp(alpha + beta - norm[None, :, None])
        d_move = np.zeros_like(p["move"])
        for i in range(1, t):
            gold += move[y[:, i - 1], y[:, i]] + em[i][rows, y[:, i]]
            pair = np.exp(alpha[i - 1][:, :, None] + move[None] + (em[i] + beta[i] - norm[:, None])[:, None, :])
            d_move += pair.sum(axis=0)
            np.add.at(d_move, (y[:, i - 1], y[:, i]), -1)
        for i in range(t):
            d_em[i][rows, y[:, i]] -= 1
        d_em /= b
        grad = {"move": d_move / b, "first": d_em[0].sum(axis=0), "out_bias": d_em.sum(axis=(0, 1)), "out": np.einsum("tbh,tbk->hk", states, d_em)}
        d_state = d_em @ p["out"].T
        d_h_all = np.stack([d_state[:, :, :h_n], d_state[::-1, :, h_n:]], axis=1)
        d_cell, d_bias = np.zeros_like(p["cell"]), np.zeros_like(p["bias"])
        d_e = np.zeros((2, b, t, p["embed"].shape[1]), np.float32)
        dh = np.zeros((2, b, h_n), np.float32)
        dc = np.zeros_like(dh)
        n_e = p["embed"].shape[1]
        for i in range(t - 1, -1, -1):
            u, s, g, c_old, tc = tape[i]
            dh = dh + d_h_all[i]
            si, sf, so = s[:, :, :h_n], s[:, :, h_n : 2 * h_n], s[:, :, 2 * h_n :]
            dc = dc + dh * so * (1 - tc * tc)
            dz = np.concatenate([dc * g * si * (1 - si), dc * c_old * sf * (1 - sf), dh * tc * so * (1 - so), dc * si * (1 - g * g)], axis=2)
            d_cell += np.matmul(u.transpose(0, 2, 1), dz)
            d_bias += dz.sum(axis=1)
            du = np.matmul(dz, p["cell"].transpose(0, 2, 1))
            d_e[:, :, i] = du[:, :, :n_e]
            dh = du[:, :, n_e:]
            dc = dc * sf
        d_embed = np.zeros_like(p["embed"])
        np.add.at(d_embed, x, d_e[0] + d_e[1][:, ::-1])
        grad |= {"cell": d_cell, "bias": d_bias, "embed": d_embed}
        return float((norm - gold).mean()), grad

    def fit(self, x: np.ndarray, y: np.ndarray, epochs: int = 6, batch: int = 96, rate: float = 0.02, seed: int = 11) -> list[float]:
        """Adam over shuffled batches; the mean loss of each epoch."""
        rng = np.random.default_rng(seed)
        m1 = {k: np.zeros_like(v) for k, v in self.p.items()}
        m2 = {k: np.zeros_like(v) for k, v in self.p.items()}
        step, losses = 0, []
        for _ in range(epochs):
            order, total = rng.permutation(len(x)), []
            for at in range(0, len(x), batch):
                rows = order[at : at + batch]
                loss, grad = self.loss(x[rows], y[rows])
                total.append(loss)
                step += 1
                size = np.sqrt(sum(float((g * g).sum()) for g in grad.values()))
                clip = min(1.0, 5.0 / (size + 1e-9))
                for k, g in grad.items():
                    g = g * clip
                    m1[k] = 0.9 * m1[k] + 0.1 * g
                    m2[k] = 0.99 * m2[k] + 0.01 * g * g
                    self.p[k] -= (rate * (m1[k] / (1 - 0.9**step)) / (np.sqrt(m2[k] / (1 - 0.99**step)) + 1e-8)).astype(np.float32)
            losses.append(float(np.mean(total)))
        return losses
