"""Language identification with a bidirectional gated recurrent network over bytes.

Trained in numpy by backpropagation through time on a bounded sample of labelled rows.  Every byte position gets class
probabilities from the states of both directions; a document's probabilities are the mean over its letter positions.  A
text is cut into segments of ``SEGMENT`` bytes, all of which are scored, so long texts batch as well as short ones.

Gates use x / (1 + |x|) in place of tanh, and half of one plus that in place of the logistic function.

Bound of what is fitted: ``MAX_TRAIN`` rows (those of smallest hashed id), ``PER_ROW`` stretches of ``STEPS`` bytes each.

Cases: NULL text, or one without a letter, is ``und`` with score 0; so is every text if no labelled row can be learned
from.  Ties go to the first language in order.  Repeated rows get equal results.  An empty table gives an empty result.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from readbins import runtime
from readbins.llm import textkernel as K
from readbins.llm.frames import append_columns, bounded_ids

HIDDEN = 8
SEGMENT, LANES = 128, 2048
MAX_TRAIN, PER_ROW, STEPS = 3000, 4, 48
UPDATES, TRAIN_LANES, RATE = 300, 256, 0.02

LETTER = np.zeros(256, bool)
LETTER[65:91] = LETTER[97:123] = LETTER[128:] = True


def soft(x: np.ndarray) -> np.ndarray:
    return x / (1 + np.abs(x))


@dataclass
class Network:
    """``inputs[d]``: byte -> gate inputs (3H x 256); ``states[d]``: 3H x H; ``out``: C x 2H; ``bias``: C."""

    languages: list[str]
    inputs: list[np.ndarray]
    states: list[np.ndarray]
    out: np.ndarray
    bias: np.ndarray

    @classmethod
    def fresh(cls, languages: list[str], seed: int = 11) -> Network:
        rng = np.random.default_rng(seed)
        make = lambda a, b, s: (rng.standard_normal((a, b)) * s).astype(np.float32)
        return cls(languages, [make(3 * HIDDEN, 256, 0.3) for _ in range(2)], [make(3 * HIDDEN, HIDDEN, 0.3) for _ in range(2)], make(len(languages), 2 * HIDDEN, 0.3), np.zeros((len(languages), 1), np.float32))

    def parameters(self) -> list[np.ndarray]:
        return [*self.inputs, *self.states, self.out, self.bias]

    def step(self, d: int, x: np.ndarray, h: np.ndarray, gates: np.ndarray) -> np.ndarray:
        """The next state of all lanes; ``gates`` is working space of 3H x lanes."""
        H = HIDDEN
        np.take(self.inputs[d], x, axis=1, out=gates, mode="clip")
        u = self.states[d] @ h
        both = gates[: 2 * H]
        both += u[: 2 * H]
        size = np.abs(both)
        size += 1
        both /= size
        both *= 0.5
        both += 0.5
        new = gates[2 * H :]
        u = u[2 * H :]
        u *= both[H:]
        new += u
        size = np.abs(new)
        size += 1
        new /= size
        h = h - new
        h *= both[:H]
        h += new
        return h

    def position_probabilities(self, text: np.ndarray) -> Iterator[tuple[int, np.ndarray]]:
        """(position, C x lanes) for a time-major array of bytes (length x lanes), last position first."""
        length, lanes = text.shape
        gates = np.empty((3 * HIDDEN, lanes), np.float32)
        ahead = np.empty((length, HIDDEN, lanes), np.float32)
        h = np.zeros((HIDDEN, lanes), np.float32)
        for t in range(length):
            h = self.step(0, text[t], h, gates)
            ahead[t] = h
        front, back = np.ascontiguousarray(self.out[:, :HIDDEN]), np.ascontiguousarray(self.out[:, HIDDEN:])
        h = np.zeros((HIDDEN, lanes), np.float32)
        for t in range(length - 1, -1, -1):
            h = self.step(1, text[t], h, gates)
            logits = front @ ahead[t]
            logits += back @ h
            logits += self.bias
            logits -= logits.max(axis=0)
            np.exp(logits, out=logits)
            logits /= logits.sum(axis=0)
            yield t, logits

    def label_positions(self, data: bytes) -> np.ndarray:
        """Probabilities (position x language) of one text."""
        out = np.zeros((len(data), len(self.languages)), np.float32)
        cut, place = segments(K.LOWER[np.frombuffer(data, np.uint8)], np.array([0, len(data)]))
        for t, p in self.position_probabilities(cut.T):
            at = place + t
            ok = t < np.minimum(SEGMENT, len(data) - place)
            out[at[ok]] = p.T[ok]
        return out

    def pool(self, chunk: K.Chunk) -> np.ndarray:
        """Mean probabilities over the letter positions of every document; zeros without letters."""
        data = K.LOWER[chunk.data]
        cut, place = segments(data, chunk.offsets)
        sums = np.zeros((len(cut), len(self.languages)))
        doc = np.searchsorted(chunk.offsets, place, "right") - 1
        left = chunk.offsets[doc + 1] - place
        for i in range(0, len(cut), LANES):
            text = np.ascontiguousarray(cut[i : i + LANES].T)
            counted = LETTER[text] & (np.arange(SEGMENT)[:, None] < left[i : i + LANES])
            total = np.zeros((len(self.languages), text.shape[1]), np.float32)
            for t, p in self.position_probabilities(text):
                p *= counted[t]
                total += p
            sums[i : i + LANES] = total.T
        out = np.zeros((chunk.n, len(self.languages)))
        np.add.at(out, doc, sums)
        letters = np.concatenate([[0], np.cumsum(LETTER[data])])
        return out / np.maximum(np.diff(letters[chunk.offsets]), 1)[:, None]


def segments(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(segments x SEGMENT bytes, zero behind a text's end; first byte of each)."""
    sizes = np.diff(offsets)
    count = -(-sizes // SEGMENT)
    doc = np.repeat(np.arange(len(sizes)), count)
    place = offsets[doc] + (np.arange(len(doc)) - (np.cumsum(count) - count)[doc]) * SEGMENT
    padded = np.concatenate([data, np.zeros(SEGMENT, np.uint8)])
    cut = padded[place[:, None] + np.arange(SEGMENT)]
    cut[np.arange(SEGMENT) >= (offsets[doc + 1] - place)[:, None]] = 0
    return cut, place


def gradients(net: Network, text: np.ndarray, want: np.ndarray, counted: np.ndarray) -> tuple[float, list[np.ndarray]]:
    """Loss and gradients of all parameters, by backpropagation through time.

    ``text``: steps x lanes; ``want``: language of each lane; ``counted``: positions that count.
    """
    H, (length, lanes) = HIDDEN, text.shape
    trace: list[list] = [[], []]
    states = [np.zeros((length, H, lanes), np.float32) for _ in range(2)]
    for d in (0, 1):
        h = np.zeros((H, lanes), np.float32)
        for t in range(length) if d == 0 else range(length - 1, -1, -1):
            a, u = net.inputs[d][:, text[t]], net.states[d] @ h
            sz, sr = soft(a[:H] + u[:H]), soft(a[H : 2 * H] + u[H : 2 * H])
            z, r = 0.5 * (1 + sz), 0.5 * (1 + sr)
            n = soft(a[2 * H :] + r * u[2 * H :])
            trace[d].append((t, h, sz, sr, z, r, n, u[2 * H :]))
            h = n + z * (h - n)
            states[d][t] = h
    both = np.concatenate(states, axis=1)
    logits = np.einsum("ck,tkl->tcl", net.out, both) + net.bias
    logits -= logits.max(axis=1, keepdims=True)
    p = np.exp(logits)
    p /= p.sum(axis=1, keepdims=True)
    n_counted = max(1.0, float(counted.sum()))
    loss = float(-(np.log(p[:, want, np.arange(lanes)] + 1e-9) * counted).sum() / n_counted)
    p[:, want, np.arange(lanes)] -= 1
    p *= counted[:, None, :] / np.float32(n_counted)
    g_out, g_bias = np.einsum("tcl,tkl->ck", p, both), p.sum(axis=(0, 2))[:, None]
    into = np.einsum("ck,tcl->tkl", net.out, p)
    g_in, g_state = [np.zeros_like(w) for w in net.inputs], [np.zeros_like(w) for w in net.states]
    for d in (0, 1):
        carried = np.zeros((H, lanes), np.float32)
        U = net.states[d]
        pieces, where = [], []
        for t, h, sz, sr, z, r, n, un in reversed(trace[d]):
            g = carried + into[t, d * H : (d + 1) * H]
            g_n = g * (1 - z) * (1 - np.abs(n)) ** 2
            g_z = g * (h - n) * 0.5 * (1 - np.abs(sz)) ** 2
            g_r = g_n * un * 0.5 * (1 - np.abs(sr)) ** 2
            to_state = np.concatenate([g_z, g_r, g_n * r])
            g_state[d] += to_state @ h.T
            carried = g * z + U.T @ to_state
            pieces.append(np.concatenate([g_z, g_r, g_n]))
            where.append(text[t])
        flat, at = np.concatenate(pieces, axis=1), np.concatenate(where)
        for row in range(3 * H):
            g_in[d][row] = np.bincount(at, weights=flat[row], minlength=256)
    return loss, [*g_in, *g_state, g_out.astype(np.float32), g_bias.astype(np.float32)]


def train(languages: list[str], lanes: np.ndarray, labels: np.ndarray, updates: int = UPDATES, seed: int = 5) -> Network:
    """Adam over stretches (rows of ``lanes``), languages drawn alike."""
    rng, net = np.random.default_rng(seed), Network.fresh(languages)
    by = [np.flatnonzero(labels == k) for k in range(len(languages))]
    first, second = [np.zeros_like(p) for p in net.parameters()], [np.zeros_like(p) for p in net.parameters()]
    for i in range(1, updates + 1):
        pick = np.concatenate([rng.choice(b, max(1, TRAIN_LANES // len(by))) for b in by])
        text = np.ascontiguousarray(lanes[pick].T)
        _, slopes = gradients(net, text, labels[pick], LETTER[text].astype(np.float32))
        rate = RATE * (1 - 0.9 * i / updates)
        for p, g, m, v in zip(net.parameters(), slopes, first, second, strict=True):
            m += 0.1 * (g - m)
            v += 0.01 * (g * g - v)
            p -= rate * (m / (1 - 0.9**i)) / (np.sqrt(v / (1 - 0.99**i)) + 1e-6)
    return net


def fit(docs: DataFrame, may_learn: F.Column, max_rows: int = MAX_TRAIN) -> Network | None:
    """A network from at most ``max_rows`` labelled rows; the driver gets their short stretches only."""
    ids = docs.filter(may_learn & F.col("lang").isNotNull() & F.col("text").isNotNull() & F.col("doc_id").isNotNull())
    # of every language alike, those of smallest hashed id, so that a rare one is learned too
    ids = ids.groupBy("doc_id").agg(F.min("lang").alias("lang"))
    of = runtime.cut(ids.groupBy("lang").agg(F.count(F.lit(1)).alias("held")), "languages")
    share = max(1, max_rows // max(1, of.count()))
    near = ids.join(F.broadcast(of), "lang").filter((F.xxhash64("doc_id") / F.lit(2.0**64) + 0.5) * F.col("held") < 2 * share + 50)
    place = F.row_number().over(Window.partitionBy("lang").orderBy(F.xxhash64("doc_id"), "doc_id"))
    ids = near.withColumn("place", place).filter(F.col("place") <= share).select("doc_id", "place")
    ids = bounded_ids(docs, runtime.cut(ids.orderBy("place", "doc_id").limit(max_rows), "learn-ids"), max_rows, [F.col("place"), F.col("doc_id")])
    rows = docs.filter(may_learn & F.col("lang").isNotNull() & F.col("text").isNotNull()).select("doc_id", "text", "lang").join(F.broadcast(ids.select("doc_id")), "doc_id")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for doc_id, text, lang in zip(*(batch[c].to_pylist() for c in ("doc_id", "text", "lang")), strict=True):
                data = text.encode()
                if not any(c.isalpha() for c in text):
                    continue
                for k in range(PER_ROW):
                    at = zlib.crc32(f"{doc_id}:{k}".encode()) % max(1, len(data) - STEPS + 1)
                    out.append((lang, data[at : at + STEPS].ljust(STEPS, b"\0")))
            if out:
                yield pa.RecordBatch.from_arrays([pa.array([o[0] for o in out]), pa.array([o[1] for o in out])], ["lang", "stretch"])

    got = sorted((r["lang"], bytes(r["stretch"])) for r in rows.mapInArrow(run, "lang string, stretch binary").collect())
    languages = sorted({g[0] for g in got})
    if not languages:
        return None
    lanes = K.LOWER[np.frombuffer(b"".join(g[1] for g in got), np.uint8).reshape(-1, STEPS)]
    return train(languages, lanes, np.array([languages.index(g[0]) for g in got]))


def identify(docs: DataFrame, net: Network | None, keep: list[str] | None = None) -> DataFrame:
    """``docs`` with lang_pred and lang_score."""

    def make(batch: pa.RecordBatch) -> list[pa.Array]:
        names, scores = [], []
        for chunk in K.chunks(batch["text"]):
            if net is None:
                names += ["und"] * chunk.n
                scores += [0.0] * chunk.n
                continue
            pooled = net.pool(chunk)
            ascii_letters = np.concatenate([[0], np.cumsum(LETTER[chunk.data] & (chunk.data < 128))])
            plain = np.diff(ascii_letters[chunk.offsets]) > 0
            for i in range(chunk.n):
                if plain[i] or any(c.isalpha() for c in chunk.bytes_of(i).decode("utf-8", "replace")):
                    best = int(pooled[i].argmax())
                    names.append(net.languages[best])
                    scores.append(float(min(1.0, pooled[i, best])))
                else:
                    names.append("und")
                    scores.append(0.0)
        return [pa.array(names, pa.string()), pa.array(scores, pa.float64())]

    return append_columns(docs, make, "lang_pred string, lang_score double", keep)


def op7_bigru(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = runtime.table(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    held = F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).cast("binary")) % 5 == 0
    net = fit(docs, ~held)
    return identify(docs.select("doc_id", "text"), net, keep=["doc_id"]).select("doc_id", held.alias("held_out"), "lang_pred", F.col("lang_score").alias("score"))
