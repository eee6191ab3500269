"""Language ID: a bidirectional gated recurrent network over bytes, trained here in numpy.

A text is read in segments: runs of bytes without ASCII white space, cut after ``SEGMENT`` bytes. Two
recurrent passes, one from each end, give every byte position a distribution over languages; a document's
distribution is their geometric mean over all its positions, brought to sum 1, its score the largest value. State starts anew with each
segment, so equal segments have equal labels and a worker computes a segment once while it remembers it.

Training draws a bounded sample: per language up to ``DOCS_PER_LANG`` documents by smallest hash of the id,
one for each of as many hash buckets, and up to ``SEGMENTS_PER_DOC`` segments from the whole of each.
Gradients come from backpropagation through time, steps from Adam, all from one seed.

Defined cases: a text that is null or has no letter gets ``und`` with score 0, as does everything when no
row has a label to learn from; null labels are not learned; rows are independent, so repeated rows give
repeated results; other columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, StringType

from .common import added, held, let_go, ship_code, with_text
from .grouped import slices

SEGMENT = 40
DOCS_PER_LANG = 256
SEGMENTS_PER_DOC = 160
LANGUAGES = 500
HIDDEN = 12
REMEMBERED = 500_000
#: Added to a position's probabilities before the logarithm, so that no single byte rules a language out.
FLOOR = 1e-3

_LETTER = regex.compile(r"\p{L}")


def _sigmoid(x):
    np.negative(x, out=x)
    np.exp(x, out=x)
    x += 1
    np.reciprocal(x, out=x)
    return x


class ByteGru:
    """Two gated recurrent passes over bytes and a softmax at every position."""

    def __init__(self, labels: list[str], hidden: int = HIDDEN, seed: int = 7):
        rng = np.random.default_rng(seed)
        h, k = hidden, len(labels)
        self.labels, self.hidden = labels, h
        f = np.float32
        self.w = {}
        for d in "fb":
            self.w[f"x{d}"] = (rng.standard_normal((256, 3 * h)) * 0.3).astype(f)
            self.w[f"u{d}"] = (rng.standard_normal((h, 3 * h)) / np.sqrt(h)).astype(f)
            self.w[f"c{d}"] = np.zeros(3 * h, f)
            self.w[f"o{d}"] = (rng.standard_normal((h, k)) / np.sqrt(h)).astype(f)
        self.w["co"] = np.zeros(k, f)

    def _pass(self, d: str, seq: np.ndarray, trace: list | None = None) -> np.ndarray:
        """seq: (steps, rows) bytes. States after each step: (steps, rows, hidden)."""
        h, u = self.hidden, self.w[f"u{d}"]
        table = self.w[f"x{d}"] + self.w[f"c{d}"]
        out = np.empty((*seq.shape, h), np.float32)
        state = np.zeros((seq.shape[1], h), np.float32)
        for t in range(len(seq)):
            x = table[seq[t]]
            y = state @ u
            gates = x[:, : 2 * h]
            gates += y[:, : 2 * h]
            gates = _sigmoid(gates)
            keep, reset = gates[:, :h], gates[:, h:]
            new = y[:, 2 * h :] * reset
            new += x[:, 2 * h :]
            np.tanh(new, out=new)
            if trace is not None:
                trace.append((state, keep.copy(), reset.copy(), new.copy(), y[:, 2 * h :]))
            state = (state - new) * keep
            state += new
            out[t] = state
        return out

    def _logits(self, seq: np.ndarray, traces=(None, None)):
        ahead = self._pass("f", seq, traces[0])
        back = self._pass("b", seq[::-1], traces[1])[::-1]
        return ahead, back, ahead @ self.w["of"] + back @ self.w["ob"] + self.w["co"]

    @staticmethod
    def _softmax(x: np.ndarray) -> np.ndarray:
        x = x - x.max(-1, keepdims=True)
        np.exp(x, out=x)
        x /= x.sum(-1, keepdims=True)
        return x

    def positions(self, seq: np.ndarray) -> np.ndarray:
        """(steps, rows) bytes of segments of one length -> (steps, rows, labels) probabilities."""
        return self._softmax(self._logits(seq)[2])

    def gradients(self, seq: np.ndarray, gold: np.ndarray) -> tuple[float, dict[str, np.ndarray]]:
        """Mean cross-entropy over positions and its gradients, through time in both directions."""
        h, traces = self.hidden, ([], [])
        ahead, back, logits = self._logits(seq, traces)
        p = self._softmax(logits)
        steps, rows = seq.shape
        loss = -float(np.log(np.maximum(p[:, np.arange(rows), gold], 1e-12)).mean())
        p[:, np.arange(rows), gold] -= 1
        p /= steps * rows
        flat = p.reshape(-1, p.shape[-1])
        g = {"co": flat.sum(0), "of": ahead.reshape(-1, h).T @ flat, "ob": np.ascontiguousarray(back).reshape(-1, h).T @ flat}
        for d, trace, order, dp in (("f", traces[0], seq, p), ("b", traces[1], seq[::-1], p[::-1])):
            u, out_t = self.w[f"u{d}"], self.w[f"o{d}"].T
            gx, gu = np.zeros_like(self.w[f"x{d}"]), np.zeros_like(u)
            into = np.zeros((rows, h), np.float32)
            for t in range(steps - 1, -1, -1):
                state, keep, reset, new, yn = trace[t]
                into = into + dp[t] @ out_t
                dkeep = into * (state - new) * keep * (1 - keep)
                dnew = into * (1 - keep) * (1 - new * new)
                dreset = dnew * yn * reset * (1 - reset)
                dx = np.concatenate([dkeep, dreset, dnew], 1)
                dy = np.concatenate([dkeep, dreset, dnew * reset], 1)
                np.add.at(gx, order[t], dx)
                gu += state.T @ dy
                into = into * keep + dy @ u.T
            g[f"x{d}"], g[f"u{d}"], g[f"c{d}"] = gx, gu, gx.sum(0)
        return loss, g

    def fit(self, segments: list[bytes], gold: np.ndarray, rounds: int = 3, rows: int = 256, rate: float = 0.01, seed: int = 11) -> float:
        """Batches hold segments of one length. Returns the mean loss of the last round."""
        rng = np.random.default_rng(seed)
        sizes = np.array([len(s) for s in segments])
        mean = {k: np.zeros_like(v) for k, v in self.w.items()}
        square = {k: np.zeros_like(v) for k, v in self.w.items()}
        n, last = 0, 0.0
        for r in range(rounds):
            order = rng.permutation(len(segments))
            order = order[np.argsort(sizes[order], kind="stable")]
            cuts = np.flatnonzero(np.diff(sizes[order])) + 1
            batches = [part[i : i + rows] for part in np.split(order, cuts) for i in range(0, len(part), rows)]
            rng.shuffle(batches)
            losses = []
            for b in batches:
                seq = np.frombuffer(b"".join(segments[i] for i in b), np.uint8).reshape(len(b), -1).T
                loss, g = self.gradients(seq, gold[b])
                losses.append(loss)
                n += 1
                step = rate * min(1.0, len(b) / rows + 0.05) * (0.3**r)
                for k, v in g.items():
                    mean[k] += 0.1 * (v - mean[k])
                    square[k] += 0.001 * (v * v - square[k])
                    self.w[k] -= (step * (mean[k] / (1 - 0.9**n)) / (np.sqrt(square[k] / (1 - 0.999**n)) + 1e-8)).astype(np.float32)
            last = float(np.mean(losses)) if losses else 0.0
        return last


def segments_of(text: bytes) -> list[bytes]:
    parts = text.split()
    if max(map(len, parts), default=0) > SEGMENT:
        parts = [p[i : i + SEGMENT] for p in parts for i in range(0, len(p), SEGMENT)]
    return parts


class Labeller:
    """Pools a network's positions by document; remembers sums of segments it has seen."""

    def __init__(self, net: ByteGru):
        self.net, self.at = net, {}
        self.sums = np.zeros((0, len(net.labels) + 1), np.float32)

    def _learn(self, new: list[bytes]) -> None:
        new.sort(key=len)
        sizes = np.array([len(s) for s in new])
        out = np.empty((len(new), len(self.net.labels) + 1), np.float32)
        out[:, -1] = sizes
        for part in np.split(np.arange(len(new)), np.flatnonzero(np.diff(sizes)) + 1):
            for i in range(0, len(part), 2048):
                at = part[i : i + 2048]
                seq = np.frombuffer(b"".join(new[at[0] : at[-1] + 1]), np.uint8).reshape(len(at), -1).T
                out[at, :-1] = np.log(self.net.positions(np.ascontiguousarray(seq)) + np.float32(FLOOR)).sum(0)
        start = len(self.at)
        self.at.update(zip(new, range(start, start + len(new)), strict=True))
        self.sums = np.concatenate([self.sums[:start], out])

    def pooled(self, texts: list[bytes]) -> np.ndarray:
        """Distribution of each text; zeros where there is no segment."""
        parts = [segments_of(t) for t in texts]
        flat = [s for p in parts for s in p]
        new = set(flat).difference(self.at)
        if len(self.at) + len(new) > REMEMBERED:
            self.at, self.sums, new = {}, self.sums[:0], set(flat)
        if new:
            self._learn(list(new))
        total = np.zeros((len(texts), len(self.net.labels) + 1))
        ids = np.fromiter(map(self.at.__getitem__, flat), np.int64, len(flat))
        counts = np.array([len(p) for p in parts])
        filled = np.flatnonzero(counts)
        if len(filled):
            begins = np.concatenate([[0], np.cumsum(counts)[:-1]])[filled]
            total[filled] = np.add.reduceat(self.sums[ids].astype(np.float64), begins, axis=0)
        out = np.zeros((len(texts), len(self.net.labels)))
        out[filled] = ByteGru._softmax(total[filled, :-1] / total[filled, -1:])
        return out


def labeller_of(net: ByteGru) -> Labeller:
    """The worker's labeller for a network, so that segments stay known from task to task."""
    key = b"".join(v.tobytes() for v in net.w.values())
    return held("labeller", key, lambda: Labeller(net))


def train(docs: DataFrame, usable, id_col: str = "doc_id", **fit) -> ByteGru | None:
    """Learn from rows where ``usable`` holds and lang is not null; None if there are none."""
    ship_code(docs.sparkSession)
    docs = docs.where(usable).select(id_col, "lang", "text")
    h = F.xxhash64(F.lit(5), F.col(id_col))
    drawn = (
        docs.where(F.col("lang").isNotNull() & F.col(id_col).isNotNull())
        .groupBy("lang", F.pmod(h, F.lit(DOCS_PER_LANG)).alias("part"))
        .agg(F.min_by(id_col, h).alias("pick"))
        .limit(DOCS_PER_LANG * LANGUAGES + 1)
        .collect()
    )
    if len(drawn) > DOCS_PER_LANG * LANGUAGES:
        raise ValueError(f"more than {LANGUAGES} languages to learn")
    if not drawn:
        return None
    spark = docs.sparkSession
    kind = docs.schema[id_col].dataType.simpleString()
    picks = F.broadcast(spark.createDataFrame([(r.pick, r.lang) for r in drawn], f"pick {kind}, as_lang string"))
    rows = docs.join(picks, (F.col(id_col) == F.col("pick")) & (F.col("lang") == F.col("as_lang"))).select("lang", "text", id_col)

    def cut(batches):
        let_go()
        for batch in slices(batches, 1):
            langs, parts = [], []
            for lang, text, key in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                segs = segments_of((text or "").encode())
                if len(segs) > SEGMENTS_PER_DOC:
                    rng = np.random.default_rng(zlib.crc32(f"{key}|{len(text)}".encode()))
                    segs = [segs[i] for i in np.sort(rng.choice(len(segs), SEGMENTS_PER_DOC, replace=False))]
                langs.append(lang)
                parts.append(segs)
            yield pa.RecordBatch.from_arrays([pa.array(langs, pa.string()), pa.array(parts, pa.list_(pa.binary()))], names=["lang", "parts"])

    got = sorted((r.lang, [bytes(p) for p in r.parts]) for r in rows.mapInArrow(cut, "lang string, parts array<binary>").toLocalIterator())
    labels = sorted({lang for lang, parts in got if parts})
    if not labels:
        return None
    segments = [p for _, parts in got for p in parts]
    gold = np.array([labels.index(lang) for lang, parts in got for _ in parts])
    net = ByteGru(labels)
    net.fit(segments, gold, **fit)
    return net


def label_languages(docs: DataFrame, net: ByteGru | None, keep: list[str], prefix: str = "") -> DataFrame:
    """The columns ``keep`` of ``docs`` with lang_pred and score, whose names get ``prefix``."""
    spark = docs.sparkSession
    ship_code(spark)
    schema = added(docs, keep, **{f"{prefix}lang_pred": StringType(), f"{prefix}score": DoubleType()})
    rows, place = with_text(docs, keep)
    kept = len(keep)

    def run(batches):
        labeller = labeller_of(net) if net else None
        for batch in slices(batches, place):
            texts = batch.column(place).cast(pa.large_binary()).to_pylist()
            preds, scores = ["und"] * len(texts), [0.0] * len(texts)
            readable = [i for i, t in enumerate(texts) if labeller and t and _LETTER.search(t.decode("utf-8", "replace"))]
            at = 0
            while at < len(readable):
                group, size = [], 0
                while at < len(readable) and (not group or size + len(texts[readable[at]]) <= 1 << 21):
                    size += len(texts[readable[at]])
                    group.append(readable[at])
                    at += 1
                for i, row in zip(group, labeller.pooled([texts[i] for i in group]), strict=True):
                    best = int(row.argmax())
                    preds[i], scores[i] = labeller.net.labels[best], min(1.0, float(row[best]))
            yield pa.RecordBatch.from_arrays(
                [*batch.columns[:kept], pa.array(preds, pa.string()), pa.array(scores, pa.float64())], names=schema.names
            )

    return rows.mapInArrow(run, schema)
