"""Language identification by a bidirectional gated recurrent network over bytes.

A text's bytes (A-Z lowered, white space included) are read in both directions; every byte position gets a distribution
over languages from the two hidden states, and a document's probabilities are the mean over all positions of its whole
text.  The states run on across words.  So that many rows are read at once, a text is cut into windows of ``window``
positions; each is read with ``margin`` more bytes on either side, which warm the states up and are not pooled.

Gates are piecewise linear, which numpy computes several times faster than exponentials.  Training is backpropagation
through time on a bounded sample: ``sample_docs`` documents with the smallest id hashes among the labelled ones,
``sample_spans`` evenly spaced spans of ``span`` bytes of each.

Defined cases: a null text, or one without any letter, is ``und`` with score 0; without labelled documents all are
``und``; null ids are learned from and predicted; repeated rows are predicted each; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from netquery.llm.common import remainder_is

UNKNOWN = "und"


class ByteGru:
    """Two gated recurrent layers, one per direction, and a softmax at every position.

    The byte 0 moves nothing: a state that is zero stays zero, so it fills rows up on either side.
    """

    def __init__(self, hidden: int, labels: int, seed: int = 5):
        rng = np.random.default_rng(seed)
        draw = lambda *shape: (rng.standard_normal(shape) / np.sqrt(shape[0] if shape[0] != 256 else 4)).astype(np.float32)
        self.hidden = hidden
        self.p = {"out": draw(2 * hidden, labels), "bias": np.zeros(labels, np.float32)}
        for d in "fb":  # forward, backward: bytes to gates (update, reset, candidate) and states to gates
            self.p |= {f"x{d}": draw(256, 3 * hidden), f"g{d}": draw(hidden, 2 * hidden), f"c{d}": draw(hidden, hidden)}
            self.p[f"x{d}"][0] = 0

    def _read(self, d: str, data: np.ndarray, keep: list | None) -> np.ndarray:
        """States after each byte, (time, rows, hidden); data: (time, rows) in reading order."""
        n, rows = self.hidden, data.shape[1]
        kind = self.p["out"].dtype
        x_of, g_of, c_of = self.p[f"x{d}"], self.p[f"g{d}"], self.p[f"c{d}"]
        h, states = np.zeros((rows, n), kind), np.empty((len(data), rows, n), kind)
        for t, now in enumerate(data):
            x = x_of.take(now, axis=0)
            gates = h @ g_of
            gates += x[:, : 2 * n]
            gates *= 0.25
            gates += 0.5
            np.clip(gates, 0, 1, out=gates)
            z, r = gates[:, :n], gates[:, n:]
            c = (r * h) @ c_of
            c += x[:, 2 * n :]
            np.clip(c, -1, 1, out=c)
            if keep is not None:
                keep.append((h, z, r, c))
            h = states[t]
            old = keep[-1][0] if keep is not None else (states[t - 1] if t else np.zeros((rows, n), kind))
            np.subtract(old, c, out=h)
            h *= z
            h += c
        return states

    def forward(self, data: np.ndarray, keep: dict | None = None) -> np.ndarray:
        """(time, rows, labels): probabilities at every position; data: (time, rows)."""
        trace = {d: [] if keep is not None else None for d in "fb"}
        fore, back = self._read("f", data, trace["f"]), self._read("b", data[::-1], trace["b"])[::-1]
        n = self.hidden
        logits = fore @ self.p["out"][:n]
        logits += back @ self.p["out"][n:]
        logits += self.p["bias"]
        logits -= logits.max(axis=2, keepdims=True)
        e = np.exp(logits, out=logits)
        if keep is not None:
            keep |= {"both": np.concatenate((fore, back), axis=2), "trace": trace}
        e /= e.sum(axis=2, keepdims=True)
        return e

    def gradients(self, data: np.ndarray, label: np.ndarray, weight: np.ndarray) -> tuple[float, dict]:
        """Mean cross-entropy over positions, and its gradients through time; data: (rows, time)."""
        keep: dict = {}
        data = data.T
        prob, n = self.forward(data, keep), self.hidden
        rows = np.arange(data.shape[1])
        scale = (weight[None] * (data > 0)).astype(prob.dtype)
        scale /= scale.sum()
        loss = float(-(np.log(prob[:, rows, label] + 1e-9) * scale).sum())
        d_logits = prob
        d_logits[:, rows, label] -= 1
        d_logits *= scale[:, :, None]
        grad = {k: np.zeros_like(v) for k, v in self.p.items()}
        flat = lambda x: x.reshape(-1, x.shape[-1])
        grad["out"] = flat(keep["both"]).T @ flat(d_logits)
        grad["bias"] = d_logits.sum(axis=(0, 1))
        d_both = d_logits @ self.p["out"].T
        for d, d_states, read in (("f", d_both[:, :, :n], data), ("b", d_both[::-1, :, n:], data[::-1])):
            dh = np.zeros((data.shape[1], n), prob.dtype)
            d_x = np.empty((*data.shape, 3 * n), prob.dtype)
            for t in range(len(data) - 1, -1, -1):
                h, z, r, c = keep["trace"][d][t]
                dh = dh + d_states[t]
                da_c = dh * (1 - z) * (np.abs(c) < 1)
                d_rh = da_c @ self.p[f"c{d}"].T
                da_z = dh * (h - c) * (0.25 * ((z > 0) & (z < 1)))
                da_r = d_rh * h * (0.25 * ((r > 0) & (r < 1)))
                da_g = np.concatenate((da_z, da_r), axis=1)
                grad[f"c{d}"] += (r * h).T @ da_c
                grad[f"g{d}"] += h.T @ da_g
                d_x[t, :, : 2 * n], d_x[t, :, 2 * n :] = da_g, da_c
                dh = dh * z + d_rh * r + da_g @ self.p[f"g{d}"].T
            hot = read.reshape(-1)
            order = np.argsort(hot, kind="stable")
            values, starts = np.unique(hot[order], return_index=True)
            grad[f"x{d}"][values] = np.add.reduceat(flat(d_x)[order], starts, axis=0)
            grad[f"x{d}"][0] = 0
        return loss, grad


def train(spans: list[bytes], labels: np.ndarray, n_labels: int, hidden: int = 8, steps: int = 300, batch: int = 512, rate: float = 0.02, seed: int = 5) -> ByteGru:
    """Adam over batches of spans, filled up with byte 0; languages count alike."""
    net, rng = ByteGru(hidden, n_labels, seed), np.random.default_rng(seed)
    share = np.bincount(labels, minlength=n_labels).astype(np.float32)
    weight = (len(labels) / (n_labels * np.maximum(share, 1)))[labels].astype(np.float32)
    data = rows_of(spans, max(map(len, spans)))
    m, v = ({k: np.zeros_like(x) for k, x in net.p.items()} for _ in range(2))
    order = np.empty(0, np.int64)
    for step in range(1, steps + 1):
        if len(order) < min(batch, len(spans)):
            order = rng.permutation(len(spans))
        pick, order = order[:batch], order[batch:]
        _, grad = net.gradients(data[pick], labels[pick], weight[pick])
        slow = rate * min(1.0, 2 * (1 - step / (steps + 1)))  # falls in the second half
        for k, g in grad.items():
            m[k] = 0.9 * m[k] + 0.1 * g
            v[k] = 0.999 * v[k] + 0.001 * g * g
            net.p[k] -= slow * (m[k] / (1 - 0.9**step)) / (np.sqrt(v[k] / (1 - 0.999**step)) + 1e-7)
    return net


def rows_of(spans: list[bytes], width: int) -> np.ndarray:
    """(rows, width) of bytes, filled up with 0."""
    return np.frombuffer(b"".join(x.ljust(width, b"\0") for x in spans), np.uint8).reshape(len(spans), width)


def _spread(text: bytes, most: int, span: int) -> list[bytes]:
    """At most ``most`` spans, evenly spaced over the whole text."""
    text = text.lower()
    room = max(0, len(text) - span)
    n = min(most, -(-len(text) // span))
    return [text[i * room // max(1, n - 1) :][:span] for i in range(n)]


def sample(labelled: DataFrame, sample_docs: int, sample_spans: int, span: int) -> list[tuple[str, list[bytes]]]:
    """(lang, spans) of the documents with the smallest id hashes; ids alone are ranked, then their texts are read."""
    mark = F.xxhash64("doc_id")
    last = labelled.select(mark.alias("mark")).orderBy("mark").limit(sample_docs).agg(F.max("mark")).first()[0]
    if last is None:
        return []

    def spans(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            own = [_spread(t.encode(errors="replace"), sample_spans, span) for t in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(2), pa.array(own, pa.list_(pa.binary()))], names=["lang", "mark", "spans"])

    rows = labelled.filter(mark <= last).select("lang", F.col("text").cast("string").alias("text"), mark.alias("mark"))
    got = rows.mapInArrow(spans, "lang string, mark long, spans array<binary>").orderBy("mark", "lang", "spans").limit(sample_docs).toArrow()
    return list(zip(got["lang"].to_pylist(), got["spans"].to_pylist(), strict=True))


def has_letter(text: str) -> bool:
    return any(map(str.isalpha, text))


def pooled(net: ByteGru, texts: list[bytes], window: int, margin: int, rows: int = 2048) -> np.ndarray:
    """The mean over all positions of each text's probabilities; zeros for an empty one."""
    parts, owners, firsts, counts = [], [], [], []
    for i, text in enumerate(texts):
        for s in range(0, len(text), window):
            begin = max(0, s - margin)
            # the first position of the core always stands at the same place in its row
            parts.append(b"\0" * (margin - (s - begin)) + text[begin : s + window + margin])
            owners.append(i)
            counts.append(min(window, len(text) - s))
    sums = np.zeros((len(texts), len(net.p["bias"])))
    owners, counts = np.array(owners, np.int64), np.array(counts, np.int64)
    order = np.argsort(counts, kind="stable")
    for at in range(0, len(order), rows):
        pick = order[at : at + rows]
        data = rows_of([parts[i] for i in pick], max(len(parts[i]) for i in pick))
        most = int(counts[pick].max())
        prob = net.forward(np.ascontiguousarray(data.T))[margin : margin + most]
        prob *= (np.arange(most)[:, None] < counts[pick])[:, :, None]
        np.add.at(sums, owners[pick], prob.sum(axis=0))
    return sums / np.maximum(1, np.array([len(t) for t in texts]))[:, None]


def predict(docs: DataFrame, net: ByteGru | None, langs: list[str], *others, window: int = 256, margin: int = 16) -> DataFrame:
    """others, lang_pred, score: the network sees the text alone."""
    extra = docs.select(*others)
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in extra.schema)
    sent = docs.sparkSession.sparkContext.broadcast(net)

    def judge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = [t.encode(errors="replace").lower() if langs and t and has_letter(t) else b"" for t in batch.column(0).to_pylist()]
            names, scores, begin, size = [], [], 0, 0
            for end, text in enumerate(texts, 1):
                size += len(text)
                if size < 2_000_000 and end < len(texts):
                    continue
                for text, mean in zip(texts[begin:end], pooled(sent.value, texts[begin:end], window, margin) if langs else [None] * (end - begin), strict=True):
                    best = int(np.argmax(mean)) if text else -1
                    names.append(langs[best] if text else UNKNOWN)
                    scores.append(min(1.0, float(mean[best])) if text else 0.0)
                begin, size = end, 0
            yield pa.RecordBatch.from_arrays([*batch.columns[1:], pa.array(names, pa.string()), pa.array(scores, pa.float64())], names=[*batch.schema.names[1:], "lang_pred", "score"])

    asked = docs.select(F.col("text").cast("string").alias("_read"), *others)
    return asked.mapInArrow(judge, f"{schema}, lang_pred string, score double")


def fit(labelled: DataFrame, sample_docs: int = 2000, sample_spans: int = 12, span: int = 48, **how) -> tuple[ByteGru | None, list[str]]:
    """The network and its languages, from rows with lang and text."""
    got = sample(labelled.filter("lang is not null and text is not null"), sample_docs, sample_spans, span)
    langs = sorted({x for x, spans in got if spans})
    pairs = [(w, langs.index(x)) for x, spans in got for w in spans]
    if not pairs:
        return None, []
    return train([w for w, _ in pairs], np.array([k for _, k in pairs]), len(langs), **how), langs


def identify(docs: DataFrame, modulus: int = 3, value: int = 1, **how) -> DataFrame:
    """doc_id, held_out, lang_pred, score: learned from the documents that are not held out."""
    held = remainder_is(F.col("doc_id"), modulus, value)
    net, langs = fit(docs.filter(~held), **how)
    return predict(docs, net, langs, "doc_id", held.alias("held_out"))


def keep_identified(docs: DataFrame, least_score: float = 0.3, **how) -> DataFrame:
    """The documents with a letter in them and a language of at least least_score; learned from their own labels."""
    net, langs = fit(docs, **how)
    whole = F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("_doc")
    judged = predict(docs.withColumn("_doc", whole).select("text", "_doc"), net, langs, "_doc")
    kept = judged if not langs else judged.filter((F.col("lang_pred") != UNKNOWN) & (F.col("score") >= least_score))
    return kept.select("_doc.*")
