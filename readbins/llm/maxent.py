"""Hashed maximum-entropy language model: n-gram and skip features, class-factored softmax, distributed gradient updates.

    P(word | history) = P(class | history) * P(subclass | class, history) * P(word | class, subclass)

The class follows from the form of a word (its last two bytes) and the subclass from its hash, so words never seen have
both; class 0 is the end of a text and has no more to tell.  Both first factors are softmaxes over hashed features of the
words before: the last word, a skip to the second, a skip to the third (classes only), and the pair of the last two; within
a class the features are hashed together with it.  The last factor has one feature per word, for which maximum entropy has
the closed form of counts: (c + 1) / (N + V + 1) with N and V of the subclass, and 1 / (N + V + 1) for all that is new.
So the probabilities of all words and of what is new sum to one after any history.

One pass turns documents into blocks of codes with a dictionary per block.  Dictionaries are summed over all training
documents into exact counts; each block gets back the counts of its own words.  Training goes in rounds over disjoint
parts of the blocks: every task starts from the current weights, makes gradient steps over its whole share, and emits its
change; changes are summed by slices of the table, and a row of weights moves by the mean over the tasks that touched it.

Cases: NULL text is empty: one end token.  NULL ids count as the text ''.  Rows repeated count each.  An empty table gives
an empty result; without training rows all counts are 0 and weights stay 0.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from readbins import runtime
from readbins.llm import textkernel as K

CLASSES, SUBCLASSES = 16, 16
#: Rows of the weight table for: last word, second word before, third word before, pair of the last two.
ROOM = (8192, 2048, 2048, 4096)
#: Rows for the same within a class, but for the third word: and one row for the class alone.
INNER = (8192, 4096, 4096, CLASSES)
ROUNDS, BATCH, RATE = 2, 8192, 0.25
BLOCK_BYTES = 8 << 20
SLICES = 16
END = K.U64(0x1F3D5B79A2C4E687)

BLOCK_SCHEMA = "block long, doc_ids array<{kind}>, held array<boolean>, ends array<int>, codes binary, marks array<long>, forms array<int>, seen array<int>"


def class_of(forms: np.ndarray) -> np.ndarray:
    """Class of a word by its last two bytes (form 0: the end)."""
    return np.where(forms == 0, 0, 1 + (forms.astype(np.int64) * 40503 >> 4) % (CLASSES - 1))


def subclass_of(marks: np.ndarray) -> np.ndarray:
    return ((marks >> K.U64(20)) % K.U64(SUBCLASSES)).astype(np.int64)


def tokens_of(chunk: K.Chunk) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(hashes, forms, ends) of all tokens of a chunk, an end behind each document."""
    data = K.LOWER[chunk.data]
    w = K.words(chunk)
    last = data[w.ends - 1].astype(np.int64)
    form = 1 + last * 256 + np.where(w.ends - w.starts > 1, data[np.maximum(w.ends - 2, 0)], 0)
    at = w.bounds[1:] + np.arange(chunk.n)
    place = np.ones(len(form) + chunk.n, bool)
    place[at] = False
    marks, forms = np.full(len(place), END, K.U64), np.zeros(len(place), np.int64)
    marks[place], forms[place] = K.word_hashes(data, w), form
    return marks, forms, at + 1


def encode(parts: list[tuple], held: np.ndarray) -> dict:
    """Codes over the block's own dictionary, frequent words first."""
    marks, forms = np.concatenate([p[0] for p in parts]), np.concatenate([p[1] for p in parts])
    base = np.cumsum([0, *[len(p[0]) for p in parts]])
    ends = np.concatenate([p[2] + b for p, b in zip(parts, base, strict=False)])
    unique, first, codes, often = np.unique(marks, return_index=True, return_inverse=True, return_counts=True)
    order = np.argsort(-often, kind="stable")
    rank = np.empty(len(order), np.int64)
    rank[order] = np.arange(len(order))
    codes = rank[codes]
    training = np.repeat(~held, np.diff(np.concatenate([[0], ends])))
    return {"ends": ends, "codes": codes, "marks": unique[order], "forms": forms[first][order], "seen": np.bincount(codes[training], minlength=len(unique))}


def planes(codes: np.ndarray) -> bytes:
    """Low, middle and high bytes of the codes, each together: frequent words leave the upper ones zero."""
    if len(codes) and codes.max() >= 1 << 24:
        raise ValueError("a block's dictionary is too large")
    return b"".join((codes >> shift & 255).astype(np.uint8).tobytes() for shift in (0, 8, 16))


def from_planes(data) -> np.ndarray:
    low, middle, high = np.frombuffer(data, np.uint8).reshape(3, -1).astype(np.int64)
    return low | middle << 8 | high << 16


def blocks(docs: DataFrame, held: F.Column) -> DataFrame:
    """BLOCK_SCHEMA: whole documents as codes, written once."""
    kind = dict(docs.dtypes)["doc_id"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        number = TaskContext.get().partitionId() << 32
        one = lambda a: pa.ListArray.from_arrays(pa.array([0, len(a)], pa.int32()), a)

        def block(parts: list[tuple], ids: list[pa.Array], out: list[pa.Array]) -> pa.RecordBatch:
            ids, out = pa.concat_arrays(ids), pa.concat_arrays(out)
            e = encode(parts, np.asarray(out.to_numpy(zero_copy_only=False), bool))
            return pa.RecordBatch.from_arrays(
                [pa.array([number]), one(ids), one(out), one(pa.array(e["ends"].astype(np.int32))), pa.array([planes(e["codes"])], pa.binary()), one(pa.array(e["marks"].view(np.int64))), one(pa.array(e["forms"].astype(np.int32))), one(pa.array(e["seen"].astype(np.int32)))],
                ["block", "doc_ids", "held", "ends", "codes", "marks", "forms", "seen"],
            )

        parts, ids, out, size = [], [], [], 0
        for batch in batches:
            for chunk in K.chunks(batch["text"]):
                parts.append(tokens_of(chunk))
                ids.append(batch["doc_id"].slice(chunk.rows.start, chunk.n))
                out.append(batch["held"].slice(chunk.rows.start, chunk.n))
                size += len(chunk.data)
                if size >= BLOCK_BYTES:
                    yield block(parts, ids, out)
                    parts, ids, out, size, number = [], [], [], 0, number + 1
        if parts:
            yield block(parts, ids, out)

    rows = docs.select("doc_id", "text", held.alias("held"))
    return runtime.cut(rows.mapInArrow(run, BLOCK_SCHEMA.format(kind=kind)), "blocks")


def features(codes: np.ndarray, starts: np.ndarray, marks: np.ndarray, classes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Row numbers of the features of every token for its class, and for its subclass within its class.

    Before a text stands a start token.
    """
    n = len(codes)
    since = np.arange(n) - np.repeat(starts, np.diff(np.append(starts, n)))
    word = K.mix(marks)[codes]

    def back(k):
        out = np.full(n, K.U64(k * 1315423911), K.U64)
        ok = since >= k
        out[ok] = word[np.flatnonzero(ok) - k]
        return out

    one, two, three = back(1), back(2), back(3)
    pair = K.mix(one * K.U64(31) + two)
    salt = K.mix(classes[codes].astype(K.U64) + K.U64(101))
    outer = zip([one, K.mix(two + K.U64(2)), K.mix(three + K.U64(3)), pair], ROOM, np.cumsum([0, *ROOM[:-1]]), strict=True)
    inner = zip([K.mix(one + salt), K.mix(two * K.U64(5) + salt), K.mix(pair + salt)], INNER, sum(ROOM) + np.cumsum([0, *INNER[:-2]]), strict=False)
    place = lambda parts: [(h % K.U64(size)).astype(np.int64) + base for h, size, base in parts]
    return np.stack(place(outer)), np.stack([*place(inner), sum(ROOM) + sum(INNER[:-1]) + classes[codes]])


def class_logits(weights: np.ndarray, bias: np.ndarray, rows: np.ndarray) -> np.ndarray:
    out = weights[rows[0]] + bias
    for r in rows[1:]:
        out += weights[r]
    return out


def softmax(logits: np.ndarray) -> np.ndarray:
    logits -= logits.max(axis=1, keepdims=True)
    np.exp(logits, out=logits)
    logits /= logits.sum(axis=1, keepdims=True)
    return logits


def descend(weights: np.ndarray, energy: np.ndarray, touched: np.ndarray, rows: np.ndarray, slope: np.ndarray) -> None:
    """One step of the feature rows against the slope of their tokens."""
    for r in rows:
        # numpy orders 16-bit numbers by radix
        order = np.argsort(r.astype(np.uint16) if len(weights) <= 1 << 16 else r, kind="stable")
        at = r[order]
        first = np.flatnonzero(np.concatenate([[True], at[1:] != at[:-1]]))
        rows_at = at[first]
        total = np.add.reduceat(slope[order], first, axis=0)
        energy[rows_at] += (total * total).mean(axis=1)
        weights[rows_at] -= (RATE / np.sqrt(1e-6 + energy[rows_at]))[:, None] * total
        touched[rows_at] = True


def train_block(block: dict, weights: np.ndarray, bias: np.ndarray, energy: np.ndarray, touched: np.ndarray) -> int:
    """Gradient steps over the training tokens of one block, in place; the number of tokens."""
    starts = np.concatenate([[0], block["ends"][:-1]])
    classes, subclasses = class_of(block["forms"]), subclass_of(block["marks"])
    outer, inner = features(block["codes"], starts, block["marks"], classes)
    label, sublabel = classes[block["codes"]], subclasses[block["codes"]]
    use = np.flatnonzero(np.repeat(~block["held"], np.diff(np.append(starts, len(block["codes"])))))
    for i in range(0, len(use), BATCH):
        pick = use[i : i + BATCH]
        slope = softmax(class_logits(weights, bias, outer[:, pick]))
        slope[np.arange(len(pick)), label[pick]] -= 1
        bias -= RATE * slope.mean(axis=0)
        descend(weights, energy, touched, outer[:, pick], slope)
        pick = pick[label[pick] > 0]
        if len(pick):
            slope = softmax(class_logits(weights, np.float32(0), inner[:, pick]))
            slope[np.arange(len(pick)), sublabel[pick]] -= 1
            descend(weights, energy, touched, inner[:, pick], slope)
    return len(use)


def unpack(batch: pa.RecordBatch, i: int) -> dict:
    of = lambda c, t: np.asarray(batch[c][i].values).astype(t)
    return {"held": np.asarray(batch["held"][i].values.to_numpy(zero_copy_only=False), bool), "ends": of("ends", np.int64), "codes": from_planes(batch["codes"][i].as_buffer()), "marks": np.asarray(batch["marks"][i].values).view(np.int64).astype(np.int64).view(K.U64), "forms": of("forms", np.int64)}


def train(held_blocks: DataFrame, rounds: int = ROUNDS) -> tuple[np.ndarray, np.ndarray]:
    """(weights, class bias) after ``rounds`` rounds; together they see every training token once."""
    size = sum(ROOM) + sum(INNER)
    weights, bias = np.zeros((size, CLASSES), np.float32), np.zeros(CLASSES, np.float32)
    edges = np.linspace(0, size, SLICES + 1).astype(int)
    for r in range(rounds):
        start, start_bias = weights, bias

        def run(batches: Iterator[pa.RecordBatch], start=start, start_bias=start_bias) -> Iterator[pa.RecordBatch]:
            w, b, energy, touched, seen = start.copy(), start_bias.copy(), np.zeros(size, np.float32), np.zeros(size, bool), 0
            for batch in batches:
                for i in range(batch.num_rows):
                    seen += train_block(unpack(batch, i), w, b, energy, touched)
            if not seen:
                return
            for s in range(SLICES):
                a, z = edges[s], edges[s + 1]
                yield pa.RecordBatch.from_arrays([pa.array([s]), pa.array([(w[a:z] - start[a:z]).tobytes()]), pa.array([touched[a:z].astype(np.float32).tobytes()]), pa.array([(b - start_bias).tobytes()]), pa.array([1])], ["slice", "change", "touched", "bias", "tasks"])

        def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            total: dict[int, list] = {}
            for batch in batches:
                for s, c, t, b, n in zip(*(batch[k].to_pylist() for k in ("slice", "change", "touched", "bias", "tasks")), strict=True):
                    now = [np.frombuffer(x, np.float32) for x in (c, t, b)]
                    total[s] = [x + y for x, y in zip(total[s], [*now, n], strict=True)] if s in total else [*now, n]
            for s, (c, t, b, n) in total.items():
                yield pa.RecordBatch.from_arrays([pa.array([s]), pa.array([c.tobytes()]), pa.array([t.tobytes()]), pa.array([b.tobytes()]), pa.array([n])], ["slice", "change", "touched", "bias", "tasks"])

        ddl = "slice long, change binary, touched binary, bias binary, tasks long"
        part = held_blocks.filter(F.pmod(F.xxhash64("block"), F.lit(rounds)) == r).select("held", "ends", "codes", "marks", "forms")
        sums = part.mapInArrow(run, ddl).repartition(SLICES, "slice").mapInArrow(add, ddl).collect()
        weights, bias = weights.copy(), bias.copy()
        for row in sums:
            a, z = edges[row["slice"]], edges[row["slice"] + 1]
            tasks = np.maximum(np.frombuffer(row["touched"], np.float32), 1)
            weights[a:z] += np.frombuffer(row["change"], np.float32).reshape(z - a, CLASSES) / tasks[:, None]
        if sums:
            bias += np.frombuffer(sums[0]["bias"], np.float32) / sums[0]["tasks"]
    return weights, bias


def corpus_counts(held_blocks: DataFrame) -> DataFrame:
    """(mark, form, c) of every word of the training documents: exact counts over all blocks."""
    words = held_blocks.select(F.explode(F.arrays_zip("marks", "forms", "seen")).alias("w"))
    return words.filter("w.seen > 0").groupBy(F.col("w.marks").alias("mark")).agg(F.first("w.forms").alias("form"), F.sum("w.seen").alias("c"))


def score_documents(docs: DataFrame, held: F.Column, rounds: int = ROUNDS) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score of every row of ``docs``."""
    made = blocks(docs, held)
    counts = runtime.cut(corpus_counts(made), "counts")
    form = F.col("form").cast("long")
    leaf = F.when(form == 0, 0).otherwise((1 + F.shiftright(form * 40503, 4) % (CLASSES - 1)) * SUBCLASSES + F.pmod(F.shiftright("mark", 20), F.lit(SUBCLASSES)))
    n_of, v_of = np.zeros(CLASSES * SUBCLASSES), np.zeros(CLASSES * SUBCLASSES)
    for row in counts.groupBy(leaf.cast("int").alias("leaf")).agg(F.sum("c").alias("n"), F.count(F.lit(1)).alias("v")).collect():
        n_of[row["leaf"]], v_of[row["leaf"]] = row["n"], row["v"]
    n_all, v_all = int(n_of.sum()), int(v_of.sum())
    weights, bias = train(made, rounds)
    log_room, log_base = np.log10(n_of + v_of + 1), np.log10(n_all + 1 * (v_all + 1))
    kind = dict(docs.dtypes)["doc_id"]

    def score(left: pa.Table, right: pa.Table) -> pa.Table:
        left = left.combine_chunks().to_batches()[0]
        block, ids = unpack(left, 0), left["doc_ids"][0].values
        c = np.asarray(left["seen"][0].values).astype(np.float64)
        if right.num_rows:
            c[np.asarray(right["pos"].combine_chunks())] = np.asarray(right["c"].combine_chunks())
        codes, ends = block["codes"], block["ends"]
        starts = np.concatenate([[0], ends[:-1]])
        classes, subclasses = class_of(block["forms"]), subclass_of(block["marks"])
        outer, inner = features(codes, starts, block["marks"], classes)
        seen = c[codes]
        model = np.empty(len(codes))
        label, sublabel = classes[codes], subclasses[codes]
        for i in range(0, len(codes), BATCH):
            part = slice(i, i + BATCH)
            p = softmax(class_logits(weights, bias, outer[:, part]))
            q = softmax(class_logits(weights, np.float32(0), inner[:, part]))
            at = np.arange(len(p))
            q = np.where(label[part] > 0, q[at, sublabel[part]], 1.0)
            model[part] = np.log10(np.maximum(p[at, label[part]] * q, 1e-30))
        model += np.where(classes == 0, 0.0, np.log10(c + 1) - log_room[classes * SUBCLASSES + subclasses])[codes]
        base = (np.log10(c + 1) - log_base)[codes]
        total = lambda x: np.add.reduceat(x, starts)
        return pa.table({"doc_id": ids, "held_out": pa.array(block["held"]), "n_tokens": pa.array(ends - starts), "n_known": pa.array(total((seen > 0).astype(np.int64))), "train_tokens": pa.array(np.full(len(ids), n_all)), "base_score": pa.array(total(base)), "score": pa.array(total(model))})

    # a word that its own block alone has seen needs no count from elsewhere
    words = made.select("block", F.posexplode(F.arrays_zip("marks", "seen")).alias("pos", "w")).select("block", "pos", F.col("w.marks").alias("mark"), F.col("w.seen").alias("seen"))
    words = words.join(counts.select("mark", "c"), "mark").filter("c <> seen").select(F.col("block").alias("of_block"), "pos", "c")
    left = made.select("block", "doc_ids", "held", "ends", "codes", "marks", "forms", "seen")
    ddl = f"doc_id {kind}, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double"
    return left.groupBy("block").cogroup(words.groupBy("of_block")).applyInArrow(score, ddl)


def op5_maxent(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = runtime.table(spark, sf_dir, "documents").select("doc_id", "text")
    held = F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).cast("binary")) % 7 == 2
    return score_documents(docs, held)
