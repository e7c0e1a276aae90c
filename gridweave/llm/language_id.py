"""Language identification by a bidirectional gated recurrent network over bytes.

The network is trained here, in numpy, by backpropagation through time on a bounded sample of labelled
rows.  It reads a text in windows of WINDOW bytes, labels every byte, and the document's probabilities
are the mean over all its bytes: whole texts are read, in memory that doesn't depend on their length.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from gridweave.llm.common import map_batches

WINDOW = 64
#: Windows that go through the network together.
LANES = 2048
UNKNOWN = "und"


@dataclass(frozen=True)
class Training:
    """Bounds of the labelled sample and the course of training."""

    docs_per_language: int = 300
    windows_per_doc: int = 5
    max_languages: int = 200
    hidden: int = 8
    epochs: int = 14
    batch: int = 128
    rate: float = 0.012
    seed: int = 7


class BiGRU:
    """Parameters in a dict: per direction x (257 by 3H: input table, row 256 for no byte), u (H by 3H), and the output v, c."""

    def __init__(self, languages: list[str], hidden: int = 8, seed: int = 7):
        rng = np.random.default_rng(seed)
        self.languages, self.hidden = languages, hidden
        draw = lambda *shape, s: (rng.standard_normal(shape) * s).astype(np.float32)
        self.p = {"v": draw(2 * hidden, len(languages), s=0.3), "c": np.zeros(len(languages), np.float32)}
        for d in "fb":
            self.p[f"x{d}"] = draw(257, 3 * hidden, s=0.3)
            self.p[f"u{d}"] = draw(hidden, 3 * hidden, s=hidden**-0.5)
            self.p[f"n{d}"] = np.zeros(hidden, np.float32)

    def _run(self, ids: np.ndarray, live: np.ndarray, d: str, trace: list | None = None) -> np.ndarray:
        """States of one direction: (steps, lanes, hidden), in the order of the bytes."""
        x, u, bias, h = self.p[f"x{d}"], self.p[f"u{d}"], self.p[f"n{d}"], self.hidden
        steps, lanes = ids.shape
        out = np.empty((steps, lanes, h), np.float32)
        state = np.zeros((lanes, h), np.float32)
        gates, new = np.empty((lanes, 2 * h), np.float32), np.empty((lanes, h), np.float32)
        whole = bool(live.all())
        for t in range(steps) if d == "f" else range(steps - 1, -1, -1):
            a = x[ids[t]]
            b = state @ u
            np.add(a[:, : 2 * h], b[:, : 2 * h], out=gates)
            gates *= 0.5
            np.tanh(gates, out=gates)
            gates += 1
            gates *= 0.5  # the logistic function
            z, r = gates[:, :h], gates[:, h:]
            inner = b[:, 2 * h :] + bias
            np.multiply(r, inner, out=new)
            new += a[:, 2 * h :]
            np.tanh(new, out=new)
            after = out[t]
            np.subtract(state, new, out=after)
            after *= z
            after += new
            if not whole:
                after *= live[t][:, None]
            if trace is not None:
                trace.append((t, state, z.copy(), r.copy(), inner, new.copy()))
            state = after
        return out

    def by_step(self, ids: np.ndarray, live: np.ndarray) -> Iterator[np.ndarray]:
        """The label probabilities of one byte of every lane after another: (lanes, languages) each."""
        h = self.hidden
        forward, backward = self._run(ids, live, "f"), self._run(ids, live, "b")
        for t in range(ids.shape[0]):
            y = forward[t] @ self.p["v"][:h]
            y += backward[t] @ self.p["v"][h:]
            y += self.p["c"]
            np.exp(y, out=y)  # bounded states and a small v keep this in range
            y /= y.sum(axis=1, keepdims=True)
            yield y

    def probabilities(self, ids: np.ndarray, live: np.ndarray) -> np.ndarray:
        """Sum over the live bytes of each lane of the label probabilities: (lanes, languages)."""
        total = np.zeros((ids.shape[1], len(self.languages)), np.float32)
        whole = bool(live.all())
        for t, y in enumerate(self.by_step(ids, live)):
            if not whole:
                y *= live[t][:, None]
            total += y
        return total

    def label_bytes(self, text: str) -> list[str]:
        """The most probable language at every byte of a text."""
        raw = text.encode("utf-8", "surrogatepass")
        if not raw:
            return []
        ids, live, _ = lay_out([raw])
        best = np.stack([y.argmax(axis=1) for y in self.by_step(ids, live)])
        return [self.languages[i] for i in best.T.ravel()[: len(raw)].tolist()]

    def gradients(self, ids: np.ndarray, live: np.ndarray, label: np.ndarray) -> tuple[float, dict[str, np.ndarray]]:
        """Mean cross-entropy over live bytes and its gradients, by backpropagation through time."""
        h, p = self.hidden, self.p
        traces: dict[str, list] = {"f": [], "b": []}
        states = {d: self._run(ids, live, d, traces[d]) for d in "fb"}
        both = np.concatenate([states["f"], states["b"]], axis=2)
        y = both @ p["v"] + p["c"]
        y -= y.max(axis=2, keepdims=True)
        e = np.exp(y)
        q = e / e.sum(axis=2, keepdims=True)
        n = max(1.0, float(live.sum()))
        lanes = np.arange(ids.shape[1])
        loss = float(-(np.log(q[:, lanes, label] + 1e-12) * live).sum() / n)
        q[:, lanes, label] -= 1
        q *= live[:, :, None] / n
        grad = {k: np.zeros_like(v) for k, v in p.items()}
        grad["v"] = np.einsum("tbh,tbl->hl", both, q)
        grad["c"] = q.sum(axis=(0, 1))
        back = q @ p["v"].T
        for d, part in (("f", back[:, :, :h]), ("b", back[:, :, h:])):
            carry = np.zeros((ids.shape[1], h), np.float32)
            u = p[f"u{d}"]
            for t, before, z, r, inner, new in reversed(traces[d]):
                g = (part[t] + carry) * live[t][:, None]
                dz = g * (before - new) * z * (1 - z)
                dn = g * (1 - z) * (1 - new * new)
                dr = dn * inner * r * (1 - r)
                di = dn * r
                da = np.concatenate([dz, dr, dn], axis=1)
                db = np.concatenate([dz, dr, di], axis=1)
                np.add.at(grad[f"x{d}"], ids[t], da)
                grad[f"u{d}"] += before.T @ db
                grad[f"n{d}"] += di.sum(axis=0)
                carry = g * z + db @ u.T
        return loss, grad


def lay_out(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Windows of all texts as (WINDOW, lanes) byte numbers and 0/1 marks, and the lanes of each text."""
    lanes = np.array([-(-len(t) // WINDOW) for t in texts], np.int64)
    flat = b"".join(t.ljust(n * WINDOW, b"\0") for t, n in zip(texts, lanes.tolist(), strict=True))
    ids = np.frombuffer(flat, np.uint8).reshape(-1, WINDOW).T.astype(np.int64)
    live = np.ones(ids.shape, np.float32)
    ends = np.cumsum(lanes) - 1
    for t, n, e in zip(texts, lanes.tolist(), ends.tolist(), strict=True):
        if n and len(t) % WINDOW:
            live[len(t) % WINDOW :, e] = 0
            ids[len(t) % WINDOW :, e] = 256
    return np.ascontiguousarray(ids), live, lanes


def train(sample: list[tuple[str, bytes]], settings: Training | None = None) -> BiGRU | None:
    """Fit to (language, window of bytes) pairs by Adam; None where there is no sample."""
    settings = settings or Training()
    languages = sorted({lang for lang, _ in sample})
    if not languages:
        return None
    net, rng = BiGRU(languages, settings.hidden, settings.seed), np.random.default_rng(settings.seed)
    sample = sorted(sample)
    ids, live, _ = lay_out([w[:WINDOW] for _, w in sample])
    label = np.array([languages.index(lang) for lang, _ in sample])
    first, second, step = {k: np.zeros_like(v) for k, v in net.p.items()}, {k: np.zeros_like(v) for k, v in net.p.items()}, 0
    total = settings.epochs * -(-len(sample) // settings.batch)
    for _ in range(settings.epochs):
        order = rng.permutation(len(sample))
        for at in range(0, len(order), settings.batch):
            pick = order[at : at + settings.batch]
            _, grad = net.gradients(ids[:, pick], live[:, pick], label[pick])
            step += 1
            rate = settings.rate * (1 - 0.9 * step / total)
            norm = np.sqrt(sum(float((g * g).sum()) for g in grad.values()))
            for k, g in grad.items():
                g = g * np.float32(min(1.0, 1.0 / (norm + 1e-9)))
                first[k] = 0.9 * first[k] + 0.1 * g
                second[k] = 0.99 * second[k] + 0.01 * g * g
                net.p[k] -= (rate * (first[k] / (1 - 0.9**step)) / (np.sqrt(second[k] / (1 - 0.99**step)) + 1e-8)).astype(np.float32)
    return net


def _has_letter(text: str) -> bool:
    return bool(re.search("[A-Za-z]", text)) or any(map(str.isalpha, text))


class Labeller:
    """Document predictions of a trained network."""

    def __init__(self, net: BiGRU | None):
        self.net = net

    def predict(self, texts: list[str | None]) -> list[tuple[str, float]]:
        """Language and probability of each whole text; UNKNOWN and 0 where there is no letter or no network."""
        if self.net is None:
            return [(UNKNOWN, 0.0)] * len(texts)
        sums = np.zeros((len(texts), len(self.net.languages)))
        sizes = np.zeros(len(texts))
        pending, room = [], 0
        for i, t in enumerate(texts):
            if not t or not _has_letter(t):
                continue
            raw = t.encode("utf-8", "surrogatepass")
            sizes[i] = len(raw)
            at = 0
            while at < len(raw):  # a long text fills several rounds
                piece = raw[at : at + (LANES - room) * WINDOW]
                pending.append((i, piece))
                room += -(-len(piece) // WINDOW)
                at += len(piece)
                if room >= LANES:
                    self._round(pending, sums)
                    pending, room = [], 0
        if pending:
            self._round(pending, sums)
        out = []
        for i in range(len(texts)):
            if not sizes[i]:
                out.append((UNKNOWN, 0.0))
            else:
                best = int(sums[i].argmax())
                out.append((self.net.languages[best], float(min(1.0, sums[i, best] / sizes[i]))))
        return out

    def _round(self, pending: list[tuple[int, bytes]], sums: np.ndarray) -> None:
        ids, live, lanes = lay_out([p for _, p in pending])
        got = self.net.probabilities(ids, live)
        edge = np.concatenate([[0], np.cumsum(lanes)[:-1]])
        np.add.at(sums, [i for i, _ in pending], np.add.reduceat(got.astype(np.float64), edge, axis=0))


def draw_sample(docs: DataFrame, settings: Training | None = None) -> list[tuple[str, bytes]]:
    """Windows of a bounded sample of labelled rows outside the held-out fifth.

    At most docs_per_language rows a language, those of smallest seeded hash of doc_id (repeated ids by the
    hash of their texts), and of each at most windows_per_doc windows spread over the whole text.  No more than
    these rows are dealt out or reach the driver, however often an id is repeated.
    """
    settings = settings or Training()
    labelled = docs.where(F.col("lang").isNotNull() & F.col("text").isNotNull() & (F.crc32(F.col("doc_id").cast("string")) % 5 != 0))
    counts = labelled.groupBy("lang").count().limit(settings.max_languages + 1).collect()
    if len(counts) > settings.max_languages:
        raise ValueError(f"more than {settings.max_languages} languages")
    if not counts:
        return []
    share = F.create_map(*[F.lit(x) for r in counts for x in (r["lang"], min(1.0, 2 * settings.docs_per_language / r["count"] + 1e-9))])
    draw = F.pmod(F.xxhash64(F.lit(settings.seed), "doc_id"), F.lit(1 << 40)) / float(1 << 40)
    picked = labelled.select("lang", draw.alias("u"), F.col("text").cast("string").alias("text")).where(F.col("u") < share[F.col("lang")])
    first = Window.partitionBy("lang").orderBy("u", F.xxhash64("text"))
    picked = picked.withColumn("place", F.row_number().over(first)).where(F.col("place") <= settings.docs_per_language).select("lang", "u", "text")
    most = settings.windows_per_doc

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for lang, u, text in zip(*[batch.column(k).to_pylist() for k in range(3)], strict=True):
                raw = text.encode("utf-8", "surrogatepass")
                starts = sorted({int(x) for x in np.linspace(0, max(0, len(raw) - WINDOW), most)})
                out.append((lang, u, [raw[s : s + WINDOW] for s in starts if raw]))
            yield pa.RecordBatch.from_arrays([pa.array([x[k] for x in out], t) for k, t in enumerate((pa.string(), pa.float64(), pa.list_(pa.binary())))], ["lang", "u", "windows"])

    rows = sorted(map_batches(picked, run, "lang string, u double, windows array<binary>").collect(), key=lambda r: (r[0], r[1], r[2]))
    return [(lang, bytes(w)) for lang, _, windows in rows for w in windows]


def identify_languages(docs: DataFrame, net: BiGRU | None = None, settings: Training | None = None) -> DataFrame:
    """One row a document: doc_id, held_out, lang_pred, score; ``net`` is trained on docs(lang) where not given.

    Null text, and text without a letter, is ``und`` with score 0; a null doc_id isn't held out and isn't
    learned from; repeated ids stay; an empty table gives an empty result; other columns are ignored.
    """
    net = net or train(draw_sample(docs, settings), settings)
    shared = docs.sparkSession.sparkContext.broadcast(net)  # a few thousand numbers
    rows = docs.select("doc_id", F.col("text").cast("string").alias("text"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            got = Labeller(shared.value).predict(batch.column(1).to_pylist())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([x[0] for x in got], pa.string()), pa.array([x[1] for x in got], pa.float64())], ["doc_id", "lang_pred", "score"])

    held = F.coalesce(F.crc32(F.col("doc_id").cast("string")) % 5 == 0, F.lit(False))
    out = map_batches(rows, run, f"doc_id {rows.schema['doc_id'].dataType.simpleString()}, lang_pred string, score double")
    return out.select("doc_id", held.alias("held_out"), "lang_pred", "score")


def keep_identified(docs: DataFrame, min_score: float = 0.3, net: BiGRU | None = None, settings: Training | None = None) -> DataFrame:
    """The documents whose language is told with at least ``min_score``, with the columns of ``docs``.

    Null text, and text without a letter, is und and goes, as everything does where no row is labelled; equal
    texts are told alike, so repeated rows stay or go together; a null doc_id is a row like any other, but not
    learned from; texts are read whole; an empty table stays empty.
    """
    net = net or train(draw_sample(docs, settings), settings)
    shared = docs.sparkSession.sparkContext.broadcast(net)
    place = docs.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            got = Labeller(shared.value).predict(batch.column(place).to_pylist())
            yield batch.filter(pa.array([lang != UNKNOWN and score >= min_score for lang, score in got], pa.bool_()))

    return map_batches(docs, run, docs.schema)
