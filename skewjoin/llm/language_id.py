"""Language identification by a bidirectional gated recurrent network over bytes.

The network runs over the whole text, forwards and backwards, and labels every position with language probabilities:
letters, digits, signs and white space alike. A document's probabilities pool the log-probabilities of all its
positions. Texts beyond WINDOW bytes are read in windows; each has MARGIN further bytes of the text on either side, in
which the state of either direction is built up before the first position that counts. Outside a text there are
boundary bytes. Training is backpropagation through time written in numpy, on crops of texts.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from skewjoin.llm.common import arrow_map, batch_of, crc_mod, strings

EDGE = 32
#: Positions that a window labels, and bytes of context on either side of them.
WINDOW, MARGIN = 1024, 32


def sigmoid(x: np.ndarray) -> np.ndarray:
    return 0.5 * (np.tanh(0.5 * x) + 1)


class ByteGru:
    """Embedding of bytes, one gated recurrent layer in each direction, and a softmax at every position."""

    def __init__(self, languages: list[str], hidden: int = 16, embed: int = 12, seed: int = 7):
        r = np.random.default_rng(seed)
        self.languages, self.hidden = languages, hidden
        scale = lambda *s: (r.standard_normal(s) / np.sqrt(s[0])).astype(np.float32)
        self.p = {"emb": (r.standard_normal((256, embed)) * 0.5).astype(np.float32)}
        for d in "fb":
            self.p |= {f"w{d}": scale(embed, 3 * hidden), f"u{d}": scale(hidden, 3 * hidden), f"c{d}": np.zeros(3 * hidden, np.float32)}
        self.p |= {"out": scale(2 * hidden, len(languages)), "bias": np.zeros(len(languages), np.float32)}
        self.prior = np.zeros(len(languages), np.float32)

    def _run(self, x: np.ndarray, d: str, keep: bool) -> tuple[np.ndarray, list]:
        """States for all steps of one direction; x is (steps, rows, embed) in reading order of that direction."""
        h, n = np.zeros((x.shape[1], self.hidden), np.float32), self.hidden
        states, tape = np.empty((x.shape[0], x.shape[1], n), np.float32), []
        given, u = x @ self.p[f"w{d}"] + self.p[f"c{d}"], self.p[f"u{d}"]
        for t in range(x.shape[0]):
            back = h @ u
            zr = sigmoid(given[t, :, : 2 * n] + back[:, : 2 * n])
            z, r = zr[:, :n], zr[:, n:]
            c = np.tanh(given[t, :, 2 * n :] + r * back[:, 2 * n :])
            new = h + z * (c - h)
            if keep:
                tape.append((h, z, r, c, back[:, 2 * n :]))
            states[t] = h = new
        return states, tape

    def _states(self, ids: np.ndarray, d: str) -> np.ndarray:
        """States for all steps of one direction without a tape; ids is (steps, rows) in reading order of that direction."""
        n, w, c, u = self.hidden, self.p[f"w{d}"], self.p[f"c{d}"], self.p[f"u{d}"]
        given = self.p["emb"] @ w + c
        kind = given.dtype
        # Update gate, reset gate and candidate apart, so that each is one run of memory. With e = exp(-x) a sigmoid is
        # 1 / (1 + e), and a hyperbolic tangent is 2 / (1 + e) - 1 of twice its argument: exponentials take half the time.
        scale = np.array([-1, -1, -2], kind)[:, None, None]
        table = np.ascontiguousarray(given.reshape(256, 3, n).transpose(1, 0, 2)) * scale
        weights = np.ascontiguousarray(u.reshape(n, 3, n).transpose(1, 0, 2)) * scale
        rows = ids.shape[1]
        h, one, two = np.zeros((rows, n), kind), kind.type(1), kind.type(2)
        back, seen = np.empty((3, rows, n), kind), np.empty((3, rows, n), kind)
        gates, new, z, r = back[:2], back[2], back[0], back[1]
        out = np.empty((*ids.shape, n), kind)
        with np.errstate(over="ignore"):  # an infinite e is a gate that is shut
            for t in range(len(ids)):
                np.matmul(h, weights, out=back)
                np.take(table, ids[t], axis=1, out=seen, mode="clip")
                gates += seen[:2]
                np.exp(gates, out=gates)
                gates += one
                new /= r
                new += seen[2]
                np.exp(new, out=new)
                new += one
                np.divide(two, new, out=new)
                new -= one
                new -= h
                new /= z
                h = np.add(h, new, out=out[t])
        return out

    def labels(self, ids: np.ndarray, edge: int = 1) -> np.ndarray:
        """Log-probabilities (rows, steps, languages) for rows of equal length, `edge` positions at both ends left out."""
        steps = np.ascontiguousarray(ids.T)
        f, b = self._states(steps, "f"), self._states(steps[::-1], "b")[::-1]
        inner, n = slice(edge, len(steps) - edge), self.hidden
        flat = lambda x: x[inner].reshape(-1, n).T
        # Languages first, so that sums over them run along whole positions.
        s = self.p["out"][:n].T @ flat(f)
        s += self.p["out"][n:].T @ flat(b)
        s += self.p["bias"][:, None]
        s -= s.max(0)
        s -= np.log(np.exp(s).sum(0))
        return s.reshape(len(s), -1, ids.shape[0]).transpose(2, 1, 0)

    def _back(self, x: np.ndarray, d: str, tape: list, dstates: np.ndarray, grad: dict) -> np.ndarray:
        """Backpropagation through time of one direction; gradient for x."""
        n, u, dh = self.hidden, self.p[f"u{d}"], 0.0
        dgiven = np.empty((x.shape[0], x.shape[1], 3 * n), np.float32)
        du = np.zeros_like(u)
        for t in range(x.shape[0] - 1, -1, -1):
            h, z, r, c, back_c = tape[t]
            dnew = dstates[t] + dh
            dz, dc = dnew * (c - h) * z * (1 - z), dnew * z * (1 - c * c)
            dr = dc * back_c * r * (1 - r)
            dgiven[t] = np.concatenate([dz, dr, dc], axis=1)
            dback = np.concatenate([dz, dr, dc * r], axis=1)
            du += h.T @ dback
            dh = dnew * (1 - z) + dback @ u.T
        grad[f"u{d}"] = du
        grad[f"w{d}"] = np.tensordot(x, dgiven, ((0, 1), (0, 1)))
        grad[f"c{d}"] = dgiven.sum((0, 1))
        return dgiven @ self.p[f"w{d}"].T

    def step(self, ids: np.ndarray, y: np.ndarray, weight: np.ndarray) -> dict[str, np.ndarray]:
        """Gradients of the weighted mean cross-entropy over all inner positions."""
        x = self.p["emb"][ids.T]
        f, tf = self._run(x, "f", True)
        b, tb = self._run(x[::-1], "b", True)
        both = np.concatenate([f, b[::-1]], axis=2)
        s = both @ self.p["out"] + self.p["bias"]
        s -= s.max(2, keepdims=True)
        q = np.exp(s)
        q /= q.sum(2, keepdims=True)
        q[:, np.arange(len(y)), y] -= 1
        q *= (weight / (weight.sum() * max(1, ids.shape[1] - 2)))[None, :, None]
        q[0] = q[-1] = 0
        grad = {"out": np.tensordot(both, q, ((0, 1), (0, 1))), "bias": q.sum((0, 1))}
        dboth, n = q @ self.p["out"].T, self.hidden
        dx = self._back(x, "f", tf, dboth[:, :, :n], grad) + self._back(x[::-1], "b", tb, dboth[::-1, :, n:], grad)[::-1]
        grad["emb"] = np.zeros_like(self.p["emb"])
        np.add.at(grad["emb"], ids.T, dx)
        return grad

    def fit(self, texts: list[list[bytes]], steps: int = 400, rows: int = 192, crop: int = 48, rate: float = 0.02, seed: int = 7) -> ByteGru:
        """Adam over random crops of the languages' texts, languages alike and bytes of a language alike."""
        r = np.random.default_rng(seed)
        pools = [np.frombuffer(bytes([EDGE]).join([b"", *t, b""]), np.uint8) for t in texts]
        pools = [p if len(p) >= crop else np.resize(p, crop) for p in pools]
        m, v = {k: np.zeros_like(a) for k, a in self.p.items()}, {k: np.zeros_like(a) for k, a in self.p.items()}
        for t in range(1, steps + 1):
            y = r.integers(0, len(pools), rows)
            at = (r.random(rows) * np.array([len(pools[k]) - crop + 1 for k in y])).astype(np.int64)
            ids = np.stack([pools[k][a : a + crop] for k, a in zip(y, at)])
            grad = self.step(ids, y, np.ones(rows, np.float32))
            norm = np.sqrt(sum(float((g * g).sum()) for g in grad.values()))
            lr = rate * (1 - t / (steps + 1))
            for k, g in grad.items():
                g = g * min(1.0, 1.0 / max(norm, 1e-9))
                m[k] += 0.1 * (g - m[k])
                v[k] += 0.01 * (g * g - v[k])
                self.p[k] -= lr * (m[k] / (1 - 0.9**t)) / (np.sqrt(v[k] / (1 - 0.99**t)) + 1e-8)
        return self


def encode(words: list[bytes], n: int) -> np.ndarray:
    """(rows, n + 2) byte values with the boundary byte at both ends."""
    out = np.full((len(words), n + 2), EDGE, np.uint8)
    if n:
        out[:, 1:-1] = np.frombuffer(b"".join(words), np.uint8).reshape(len(words), n)
    return out


def windows(raw: bytes) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, positions that count) of a text's windows: MARGIN, WINDOW and MARGIN bytes a row, boundary bytes outside."""
    n = -(-len(raw) // WINDOW)
    if not n:
        return np.empty((0, WINDOW + 2 * MARGIN), np.uint8), np.empty(0, np.int64)
    whole = np.full(n * WINDOW + 2 * MARGIN, EDGE, np.uint8)
    whole[MARGIN : MARGIN + len(raw)] = np.frombuffer(raw, np.uint8)
    rows = np.lib.stride_tricks.sliding_window_view(whole, WINDOW + 2 * MARGIN)[::WINDOW]
    counts = np.full(n, WINDOW)
    counts[-1] = len(raw) - (n - 1) * WINDOW
    return rows, counts


class Labeller:
    """Pools position labels to document probabilities, many windows at a time."""

    def __init__(self, model: ByteGru, rows: int = 512, long: int = 1 << 14):
        self.model, self.rows, self.long = model, rows, long

    def _windows(self, texts: list[str]) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
        for d, text in enumerate(texts):
            rows, counts = windows(text.encode("utf-8", "surrogatepass"))
            for at in range(0, len(rows), self.long):
                yield d, rows[at : at + self.long], counts[at : at + self.long]

    def probabilities(self, texts: list[str]) -> np.ndarray:
        """(documents, languages): softmax of the mean position log-probability times a bounded length."""
        total = np.zeros((len(texts), len(self.model.languages)))
        count = np.zeros(len(texts))
        held: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
        n = 0

        def flush(last: bool) -> None:
            nonlocal held, n
            rows, counts, docs = (np.concatenate(x) for x in zip(*held))
            order = np.argsort(-counts, kind="stable") if last else np.arange(len(rows))
            stop = len(rows) if last else len(rows) - len(rows) % self.rows
            for at in range(0, stop, self.rows):
                pick = order[at : min(stop, at + self.rows)]
                # Short last windows are sorted together and cut to the longest of them.
                most = int(counts[pick].max())
                labels = self.model.labels(rows[pick][:, : most + 2 * MARGIN], MARGIN)
                if (counts[pick] < most).any():
                    labels *= (np.arange(most)[None, :] < counts[pick][:, None])[:, :, None]
                np.add.at(total, docs[pick], labels.sum(1, dtype=np.float64))
            np.add.at(count, docs[order[:stop]], counts[order[:stop]])
            rest = order[stop:]
            held, n = ([(rows[rest], counts[rest], docs[rest])] if len(rest) else []), len(rest)

        for d, rows, counts in self._windows(texts):
            held.append((rows, counts, np.full(len(rows), d)))
            n += len(rows)
            if n >= 8 * self.rows:
                flush(False)
        if n:
            flush(True)
        logit = total / np.maximum(count, 1)[:, None] * np.minimum(count, 400)[:, None] + self.model.prior
        logit -= logit.max(1, keepdims=True)
        p = np.exp(logit)
        return p / p.sum(1, keepdims=True)


def sample_by_language(docs: DataFrame, doc_id: str, text: str, lang: str, most: int, crop: int, languages: int) -> list[tuple[str, str]]:
    """At most `most` labelled rows, about as many of every language, and of each a crop of at most `crop` signs at a
    place chosen by a hash of the id: so no more than most * crop signs come to the driver.

    The share taken of a language follows from its count, so no group of rows is gathered in one place.
    """
    known = docs.where(docs[lang].isNotNull() & (F.length(docs[text]) > 0)).select(docs[doc_id].alias("i"), docs[lang].alias("l"), docs[text].cast("string").alias("t"))
    counts = {r["l"]: r["n"] for r in known.groupBy("l").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "l").limit(languages).collect()}
    if not counts:
        return []
    each, space = max(1, most // len(counts)), 1 << 30
    place = F.pmod(F.xxhash64("i", F.lit("language")), F.lit(space))
    share = F.create_map(*[F.lit(x) for k, n in counts.items() for x in (k, min(space, int(space * each / n) + 1))])
    start = F.pmod(F.xxhash64("i", F.lit("crop")), F.greatest(F.length("t") - crop, F.lit(0)) + 1) + 1
    part = F.substring("t", start.cast("int"), F.lit(crop))
    rows = known.where(place < share[F.col("l")]).select("l", part.alias("t"), place.alias("p"), "i").orderBy("p", "i", "t").limit(most)
    return [(r["l"], r["t"]) for r in rows.select("l", "t").collect()]


def train(sample: list[tuple[str, str]], **how) -> ByteGru | None:
    """Fits on the sampled texts, languages weighted alike. None without any byte."""
    texts: dict[str, list[bytes]] = {}
    for l, t in sample:
        if t:
            texts.setdefault(l, []).append(t.encode("utf-8", "surrogatepass"))
    languages = sorted(texts)
    return ByteGru(languages).fit([texts[l] for l in languages], **how) if languages else None


def identify(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", lang: str = "lang", folds: int = 4, held: int = 2, most: int = 4096, crop: int = 2048, languages: int = 1024, **how) -> DataFrame:
    """(doc_id, held_out, lang_pred, score) for each row.

    Learns from rows with a known language outside the held-out fold: a bounded sample of at most `most` crops of `crop`
    signs, from the `languages` most frequent labels. Predictions use the whole text alone. `und` with score 0 where the
    text is null, has no letter, or nothing could be learned. A null id counts as not held out and is not learned
    from. Repeated rows stay and equal texts get equal labels; other columns are ignored; an empty table gives no rows.
    """
    ids = docs.schema[doc_id].dataType.simpleString()
    seen = docs.where(crc_mod(doc_id, folds) != held)
    sample = sample_by_language(seen, doc_id, text, lang, most, crop, languages)
    model = train(sample, **how) if sample else None

    def make():
        labeller = Labeller(model) if model else None

        def run(batch: pa.RecordBatch) -> pa.RecordBatch:
            texts = strings(batch.column(1))
            best, score = ["und"] * len(texts), [0.0] * len(texts)
            if labeller:
                p = labeller.probabilities(texts)
                for i, t in enumerate(texts):
                    if any(map(str.isalpha, t)):
                        k = int(p[i].argmax())
                        best[i], score[i] = model.languages[k], float(p[i][k])
            return batch_of(pa.schema([("doc_id", batch.column(0).type), ("held_out", pa.bool_()), ("lang_pred", pa.string()), ("score", pa.float64())]), batch.column(0), batch.column(2), best, score)

        return run

    rows = docs.select(docs[doc_id], docs[text].cast("string"), F.coalesce(crc_mod(doc_id, folds) == held, F.lit(False)))
    return arrow_map(rows.toDF("doc_id", "text", "held_out"), make, f"doc_id {ids}, held_out boolean, lang_pred string, score double")
