"""Language identification: a bidirectional gated recurrent network over bytes, trained in numpy through time.

A text is lower-cased, and each run of white space, ASCII marks and digits becomes one space. The network reads these
bytes in both directions, its state carried across words, and labels every position with a distribution over languages;
a document's distribution is the mean over all its positions. Long texts are read in pieces of CORE positions, each with
EDGE bytes before and after it to bring the state up, so that whole texts of any length take bounded memory and pieces
of many texts are run side by side.

Fitting reads at most SAMPLE documents (smallest hashes of their ids) with a language, and of each at most `per_text`
pieces of TRAIN bytes at even steps; every text is predicted whole. Null texts and texts without a letter are `und` with
score 0. Without training rows all texts are `und`. Rows that repeat an id are learnt from once (the first in order).
Equal texts have equal predictions up to rounding; of languages that tie the first by name is predicted. An empty table
gives no rows; extra columns are not read.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from placematch.llm.common import held_out, text_pass

SAMPLE = 3_000
CORE, EDGE = 448, 32
TRAIN = 64
AT_ONCE = 1024  # pieces that are run side by side
_GAP = bytes(32 if not (97 <= b <= 122 or b >= 128) else b for b in range(256))


def stream(text: str | None) -> bytes:
    """What the network reads of a text; nothing of a text without a letter."""
    return b" ".join((text or "").lower().encode().translate(_GAP).split()) if text and any(map(str.isalpha, text)) else b""


def pieces(raw: bytes) -> list[tuple[bytes, int, int]]:
    """(bytes, first position that counts, positions that count): each position counts in one piece."""
    return [(raw[max(0, at - EDGE) : at + CORE + EDGE], min(at, EDGE), min(CORE, len(raw) - at)) for at in range(0, len(raw), CORE)]


def _sigmoid(x):
    return 1 / (1 + np.exp(-x))


def padded(words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    size = np.fromiter(map(len, words), np.int64, len(words))
    out = np.zeros((len(words), int(size.max())), np.int64)
    mask = np.arange(out.shape[1]) < size[:, None]
    out[mask] = np.frombuffer(b"".join(words), np.uint8)
    return out, mask


@dataclass
class Network:
    """Two directions of gated recurrent units over bytes and a softmax over languages at each position."""

    languages: list[str]
    hidden: int = 12
    seed: int = 3
    p: dict[str, np.ndarray] = field(default_factory=dict)

    def __post_init__(self):
        if not self.p:
            r, h = np.random.default_rng(self.seed), self.hidden
            for d in "fb":
                self.p |= {f"e{d}": r.normal(0, 0.3, (256, 3 * h)), f"u{d}": r.normal(0, h**-0.5, (h, 2 * h)), f"v{d}": r.normal(0, h**-0.5, (h, h)), f"c{d}": np.zeros(3 * h)}
            self.p |= {"o": r.normal(0, (2 * h) ** -0.5, (2 * h, len(self.languages))), "q": np.zeros(len(self.languages))}
        self.p = {k: v.astype(np.float32) for k, v in self.p.items()}

    def states(self, x: np.ndarray, mask: np.ndarray, d: str, trace: list | None = None) -> np.ndarray:
        n, t = x.shape
        h, k = np.zeros((n, self.hidden), np.float32), self.hidden
        out = np.empty((t, n, k), np.float32)
        e, u, v = self.p["e" + d] + self.p["c" + d], self.p["u" + d], self.p["v" + d]
        for i in range(t) if d == "f" else range(t - 1, -1, -1):
            a = e[x[:, i]]
            gates = _sigmoid(a[:, : 2 * k] + h @ u)
            z, r = gates[:, :k], gates[:, k:]
            new = np.tanh(a[:, 2 * k :] + (r * h) @ v)
            live = mask[:, i, None]
            after = np.where(live, h + z * (new - h), h)
            if trace is not None:
                trace.append((i, h, z, r, new))
            out[i] = h = after
        return out

    def _add(self, x: np.ndarray, live: np.ndarray | None, d: str, out: np.ndarray) -> None:
        """Adds what one direction says of each position to out; x and live are (time, row). No states are kept."""
        k = self.hidden
        # The logistic function is 1 / (1 + exp(-x)) and the hyperbolic tangent 1 - 2 / (1 + exp(2 x)): their factors go into
        # the weights.
        factor = np.repeat(np.array([-1, -1, 2], np.float32), k)
        e, u, v, o = (self.p["e" + d] + self.p["c" + d]) * factor, -self.p["u" + d], 2 * self.p["v" + d], self.p["o"][:k] if d == "f" else self.p["o"][k:]
        h = np.zeros((x.shape[1], k), np.float32)
        with np.errstate(over="ignore"):
            for i in range(len(x)) if d == "f" else range(len(x) - 1, -1, -1):
                a = e.take(x[i], 0)
                gates = h @ u
                gates += a[:, : 2 * k]
                np.exp(gates, out=gates)
                gates += 1
                np.reciprocal(gates, out=gates)
                new = (gates[:, k:] * h) @ v
                new += a[:, 2 * k :]
                np.exp(new, out=new)
                new += 1
                np.divide(-2, new, out=new)
                new += 1
                new -= h
                new *= gates[:, :k]
                if live is not None:
                    new *= live[i][:, None]
                h = h + new
                out[i] += h @ o

    def positions(self, x: np.ndarray, mask: np.ndarray) -> np.ndarray:
        """Probabilities (time, row, language)."""
        y = np.zeros((x.shape[1], x.shape[0], len(self.languages)), np.float32) + self.p["q"]
        across, live = np.ascontiguousarray(x.T), None if mask.all() else np.ascontiguousarray(mask.T)
        for d in "fb":
            self._add(across, live, d, y)
        y -= y.max(2, keepdims=True)
        np.exp(y, out=y)
        y /= y.sum(2, keepdims=True)
        return y

    def labels(self, text: str | None) -> tuple[bytes, np.ndarray]:
        """(what is read of the text, the number of the most probable language at each of its positions)."""
        raw = stream(text)
        out = [self.positions(*padded([p]))[lead : lead + n, 0].argmax(1) for p, lead, n in pieces(raw)]
        return raw, np.concatenate(out) if out else np.zeros(0, np.int64)

    def gradients(self, x: np.ndarray, mask: np.ndarray, label: np.ndarray) -> tuple[float, dict[str, np.ndarray]]:
        """Mean cross-entropy over positions, and its gradient by backpropagation through time."""
        k, traces = self.hidden, {"f": [], "b": []}
        both = np.concatenate([self.states(x, mask, d, traces[d]) for d in "fb"], 2)
        y = both @ self.p["o"] + self.p["q"]
        y = np.exp(y - y.max(2, keepdims=True))
        y /= y.sum(2, keepdims=True)
        n, t = x.shape
        live, total = mask.T[..., None], max(1, int(mask.sum()))
        hit = y[np.arange(t)[:, None], np.arange(n)[None], label[None]]
        loss = float(-(np.log(np.maximum(hit, 1e-9)) * mask.T).sum() / total)
        dy = y.copy()
        dy[np.arange(t)[:, None], np.arange(n)[None], label[None]] -= 1
        dy = dy * live / total
        g = {name: np.zeros_like(v) for name, v in self.p.items()}
        g["o"] = both.reshape(-1, 2 * k).T @ dy.reshape(-1, dy.shape[2])
        g["q"] = dy.sum((0, 1))
        dboth = dy @ self.p["o"].T
        for side, d in enumerate("fb"):
            u, v, carry = self.p["u" + d], self.p["v" + d], np.zeros((n, k), np.float32)
            for i, h, z, r, new in reversed(traces[d]):
                own = carry + dboth[i][:, side * k : side * k + k]
                on = mask[:, i, None]
                dh = np.where(on, own, 0)
                dnew = dh * z * (1 - new**2)
                dz = dh * (new - h) * z * (1 - z)
                drh = dnew @ v.T
                dr = drh * h * r * (1 - r)
                dzr = np.hstack([dz, dr])
                da = np.hstack([dzr, dnew])
                np.add.at(g["e" + d], x[:, i], da)
                g["c" + d] += da.sum(0)
                g["u" + d] += h.T @ dzr
                g["v" + d] += (r * h).T @ dnew
                carry = np.where(on, dh * (1 - z) + drh * r + dzr @ u.T, own)
        return loss, g

    def train(self, words: list[bytes], label: np.ndarray, rounds: int = 500, batch: int = 96, rate: float = 0.02) -> list[float]:
        rng, losses = np.random.default_rng(self.seed), []
        m, s = ({k: np.zeros_like(v) for k, v in self.p.items()} for _ in range(2))
        for step in range(1, rounds + 1):
            pick = rng.integers(0, len(words), batch)
            loss, g = self.gradients(*padded([words[i] for i in pick]), label[pick])
            losses.append(loss)
            now = rate * (1 - step / (rounds + 1)) + 1e-4
            for k in self.p:
                m[k] = 0.9 * m[k] + 0.1 * g[k]
                s[k] = 0.99 * s[k] + 0.01 * g[k] ** 2
                self.p[k] = (self.p[k] - now * (m[k] / (1 - 0.9**step)) / (np.sqrt(s[k] / (1 - 0.99**step)) + 1e-6)).astype(np.float32)
        return losses


def pooled(net: Network, texts: list[str | None]) -> np.ndarray:
    """Mean probabilities over all positions of each text; zeros where there is no letter."""
    out, raw = np.zeros((len(texts), len(net.languages))), [stream(t) for t in texts]
    todo = sorted(((i, *p) for i, r in enumerate(raw) for p in pieces(r)), key=lambda p: (len(p[1]), p[0]))
    for at in range(0, len(todo), AT_ONCE):
        which, parts, lead, n = zip(*todo[at : at + AT_ONCE], strict=True)
        x, mask = padded(list(parts))
        y, t, lead = net.positions(x, mask), np.arange(x.shape[1])[:, None], np.array(lead)
        y *= ((t >= lead) & (t < lead + np.array(n)))[:, :, None]
        np.add.at(out, np.array(which), y.sum(0, dtype=np.float64))
    total = out.sum(1, keepdims=True)
    return np.divide(out, total, out=out, where=total > 0)


def drawn(ws: list, count: int) -> list:
    """At most `count` of a text's pieces, at even steps from its first to its last."""
    return ws if len(ws) <= count else [ws[i] for i in np.linspace(0, len(ws) - 1, count).astype(int)]


def fit(docs: DataFrame, sample: int = SAMPLE, per_text: int = 8, train=None, **options) -> Network | None:
    """A network from (text, lang) of rows with both; per_text: pieces drawn, at even steps, from each sampled text."""
    rows = docs.where(F.col("lang").isNotNull() & F.col("text").isNotNull() & (~held_out() if train is None else train))
    ids = rows.select("doc_id").distinct().orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample)
    chosen = rows.select("doc_id", "text", "lang").join(F.broadcast(ids), "doc_id", "left_semi")

    def make():
        def work(b):
            out = {"doc_id": b["doc_id"], "lang": b["lang"], "words": []}
            for t in b["text"]:
                raw = stream(t)
                out["words"].append(drawn([raw[i : i + TRAIN] for i in range(0, len(raw), TRAIN)], per_text))
            return out

        return work

    got = text_pass(chosen, ["doc_id", "lang", "text"], "doc_id long, lang string, words array<binary>", make)
    got = got.groupBy("doc_id").agg(F.min(F.struct("lang", "words")).alias("x")).select("x.*").collect()  # at most `sample` rows
    pairs = sorted((r["lang"], bytes(w)) for r in got for w in r["words"])
    if not pairs:
        return None
    languages = sorted({a for a, _ in pairs})
    by = {a: [w for b, w in pairs if b == a] for a in languages}
    most = max(map(len, by.values()))
    words = [w for a in languages for w in by[a]]
    # Languages weigh alike: the rarer ones are drawn more often.
    times = {a: max(1, round(most / len(by[a]))) for a in languages}
    label = np.array([i for i, a in enumerate(languages) for _ in range(len(by[a]) * times[a])])
    words = [w for a in languages for w in by[a] * times[a]]
    net = Network(languages)
    net.train(words, label, **options)
    return net


def predict(docs: DataFrame, net: Network | None) -> DataFrame:
    """doc_id, held_out, lang_pred, score (the pooled probability of that language)."""
    def make():
        def work(b):
            p = pooled(net, b["text"]) if net else np.zeros((len(b["text"]), 1))
            best, top = p.argmax(1), p.max(1) if len(p) else np.zeros(0)
            return {"doc_id": b["doc_id"], "lang_pred": [net.languages[i] if s > 0 else "und" for i, s in zip(best, top, strict=True)] if net else ["und"] * len(top), "score": top}

        return work

    return text_pass(docs, ["doc_id", "text"], "doc_id long, lang_pred string, score double", make).withColumn("held_out", held_out())


def label_positions(docs: DataFrame, net: Network) -> DataFrame:
    """doc_id, read (the bytes that the network reads), labels (the language's number, one byte for each of them)."""
    def make():
        def work(b):
            got = [net.labels(t) for t in b["text"]]
            return {"doc_id": b["doc_id"], "read": [r for r, _ in got], "labels": [x.astype(np.uint8).tobytes() for _, x in got]}

        return work

    return text_pass(docs, ["doc_id", "text"], "doc_id long, read binary, labels binary", make)
