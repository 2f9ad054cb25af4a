"""Near-duplicate detection: one-permutation hashing with optimal densification, banded buckets, star-shaped candidates.

A document's set is its distinct word shingles (64-bit hashes).  One hash deals the set over ``BINS`` bins and keeps each
bin's minimum; an empty bin borrows from a filled one that it finds by its own sequence of hashes, so bins stay
independent.  Bands of ``ROWS`` bins are bucket keys.  With 0.8 similar sets the chance to share no bucket is
(1 - 0.8^8)^64, about 8e-6, and sets less than 0.2 similar hardly ever share one.

Equal sets are folded first into classes (128 bits), so a bucket holds different sets only.  In a bucket, a star of pairs
from its most central member to the others is verified on full sets; what that hub does not take gets a star of its own.
All other pairs of a bucket are found exactly, without comparing all of them: in the group around a hub, two members that
are in different components are linked only if the shingles in which each differs from the hub have much in common, so
these differences are joined by their rarest shingles (``candidates``).  Copies changed independently share none of their
changes, so the work grows with the size of a group, not with its square, and no link is lost.

Cases: NULL or wordless text has an empty set, is linked with nothing and stands alone.  Fewer words than a shingle make
one shingle of the whole sequence.  Rows of one doc_id are one document: linked through any of their texts, one component
for all, and all rows come back.  NULL ids come back with NULL component and are kept.  An empty table gives an empty
result.  Texts of any length are hashed whole; memory follows the longest one.  Equal sets are one class, whatever ties.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from readbins import runtime
from readbins.llm import textkernel as K
from readbins.plans import labeler

BANDS, ROWS = 64, 8
SHINGLE, PERCENT = 5, 80
BINS = BANDS * ROWS
PROBES = 64
#: Stars of each bucket before what is left is joined by differences.
STARS = 2


def shingle_sets(chunk: K.Chunk, size: int) -> tuple[np.ndarray, np.ndarray]:
    """(hashes sorted within each document, bounds) of the distinct shingles of lower-cased words."""
    w = K.words(chunk)
    values = K.word_hashes(K.LOWER[chunk.data], w)
    prefix = K.Prefix(values)
    grams = prefix.windows(size)
    at = np.flatnonzero(K.valid_windows(w.bounds, size, len(grams)))
    doc = np.searchsorted(w.bounds, at, "right") - 1
    few = np.flatnonzero((w.counts > 0) & (w.counts < size))
    lone = prefix.spans(w.bounds[few], w.bounds[few + 1]) + w.counts[few].astype(K.U64)
    marks, doc = np.concatenate([grams[at], lone]), np.concatenate([doc, few])
    order = np.lexsort((marks, doc))
    marks, doc = marks[order], doc[order]
    new = np.ones(len(marks), bool)
    new[1:] = (marks[1:] != marks[:-1]) | (doc[1:] != doc[:-1])
    return marks[new], np.searchsorted(doc[new], np.arange(chunk.n + 1))


def densified_bins(marks: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """BINS minima per document with a set; rows of documents without one are zero."""
    n = len(bounds) - 1
    out = np.zeros((n, BINS), K.U64)
    has = np.flatnonzero(np.diff(bounds))
    if not len(has):
        return out
    doc = np.repeat(np.arange(n), np.diff(bounds))
    h = K.mix(marks ^ K.U64(0x5851F42D4C957F2D))
    slot = doc * BINS + ((h >> K.U64(32)) * K.U64(BINS) >> K.U64(32)).astype(np.int64)
    order = np.lexsort((h, slot))
    first = np.ones(len(order), bool)
    first[1:] = slot[order[1:]] != slot[order[:-1]]
    flat, filled = out.reshape(-1), np.zeros(n * BINS, bool)
    flat[slot[order[first]]] = h[order[first]]
    filled[slot[order[first]]] = True
    filled = filled.reshape(n, BINS)
    empty = np.argwhere(~filled & (np.diff(bounds) > 0)[:, None])
    row, bin_ = empty[:, 0], empty[:, 1]
    for probe in range(PROBES):
        if not len(row):
            return out
        source = (K.mix(bin_.astype(K.U64) * K.U64(PROBES * 4) + K.U64(probe)) >> K.U64(32)) * K.U64(BINS) >> K.U64(32)
        source = source.astype(np.int64)
        hit = filled[row, source]
        out[row[hit], bin_[hit]] = out[row[hit], source[hit]]
        row, bin_ = row[~hit], bin_[~hit]
    # what 64 probes missed (very small sets): the filled bin that follows in the bin's own random order
    rank = K.mix(np.arange(BINS * BINS, dtype=K.U64) + K.U64(77)).reshape(BINS, BINS)
    for i in range(0, len(row), 4096):
        r, b = row[i : i + 4096], bin_[i : i + 4096]
        score = np.where(filled[r], rank[b], np.iinfo(np.uint64).max)
        source = score.argmin(axis=1)
        out[r, b] = out[r, source]
    return out


def set_prints(marks: np.ndarray, bounds: np.ndarray) -> list[np.ndarray]:
    """128 bits of every set."""
    return [K.Prefix(K.mix(marks + K.U64(i)), K.BASES[i]).spans(bounds[:-1], bounds[1:]) for i in (0, 1)]


def signatures(docs: DataFrame, size: int = SHINGLE) -> DataFrame:
    """doc_id, n_shingles, s1, s2 (128 bits of the set), bands (array<long>) of every row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for chunk in K.chunks(batch["text"]):
                marks, bounds = shingle_sets(chunk, size)
                sizes = np.diff(bounds)
                bins = densified_bins(marks, bounds)
                bands = np.zeros((chunk.n, BANDS), K.U64)
                with np.errstate(over="ignore"):
                    for r in range(ROWS):
                        bands = K.mix(bands * K.U64(31) + bins.reshape(chunk.n, BANDS, ROWS)[:, :, r] + K.U64(r))
                whole = set_prints(marks, bounds)
                lists = pa.ListArray.from_arrays(pa.array(np.arange(chunk.n + 1, dtype=np.int32) * BANDS), signed_array(bands.reshape(-1)))
                yield pa.RecordBatch.from_arrays([batch["doc_id"].slice(chunk.rows.start, chunk.n), pa.array(sizes.astype(np.int64)), signed_array(whole[0]), signed_array(whole[1]), lists], ["doc_id", "n_shingles", "s1", "s2", "bands"])

    kind = dict(docs.dtypes)["doc_id"]
    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {kind}, n_shingles long, s1 long, s2 long, bands array<long>")


def signed_array(values: np.ndarray) -> pa.Array:
    return pa.array(np.ascontiguousarray(values).view(np.int64))


def full_sets(docs: DataFrame, wanted: DataFrame, size: int) -> DataFrame:
    """(cls, marks: sorted 64-bit shingle hashes as bytes) of the classes in ``wanted`` (doc_id, s1, s2, cls)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for chunk in K.chunks(batch["text"]):
                marks, bounds = shingle_sets(chunk, size)
                part = batch.slice(chunk.rows.start, chunk.n)
                prints = set_prints(marks, bounds)
                same = np.ones(chunk.n, bool)
                for name, held in zip(("s1", "s2"), prints, strict=True):
                    same &= np.asarray(part[name]) == held.view(np.int64)
                blobs = pa.Array.from_buffers(pa.binary(), chunk.n, [None, pa.py_buffer((bounds * 8).astype(np.int32).tobytes()), pa.py_buffer(marks.tobytes())])
                yield pa.RecordBatch.from_arrays([part["cls"], blobs], ["cls", "marks"]).filter(pa.array(same))

    rows = docs.join(wanted, "doc_id").select("text", "s1", "s2", "cls")
    return rows.mapInArrow(run, "cls long, marks binary").dropDuplicates(["cls"])


def verified(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Pairs (a, b) of classes with 100 * intersection >= percent * union on full sets."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keep = []
            for x, y in zip(batch["ma"], batch["mb"], strict=True):
                both = np.concatenate([np.frombuffer(x.as_buffer(), K.U64), np.frombuffer(y.as_buffer(), K.U64)])
                both.sort()
                shared = int((both[1:] == both[:-1]).sum())
                keep.append(100 * shared >= percent * (len(both) - shared))
            yield batch.select(["a", "b"]).filter(pa.array(keep, pa.bool_()))

    full = _with_sets(pairs, sets, "a", "b").filter(100 * F.least(F.length("ma"), F.length("mb")) >= percent * F.greatest(F.length("ma"), F.length("mb")))
    return full.select("a", "b", "ma", "mb").mapInArrow(run, "a long, b long")


def _with_sets(pairs: DataFrame, sets: DataFrame, a: str, b: str) -> DataFrame:
    """``pairs`` with the full sets of both ends as ma and mb."""
    return pairs.join(sets.select(F.col("cls").alias(a), F.col("marks").alias("ma")), a).join(sets.select(F.col("cls").alias(b), F.col("marks").alias("mb")), b)


def differences(groups: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """(hub, x, nx, cx, open, dx, token, rank) of the first differences of every group member from its hub.

    First come the shingles that the member adds, then those it lacks, each by hash; as many as ``candidates`` says.
    """
    few, all_ = 100 - percent, 100 + percent

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            tokens, sizes, differ = [], np.zeros(batch.num_rows, np.int64), np.zeros(batch.num_rows, np.int64)
            open_ = np.asarray(batch["component"]) != np.asarray(batch["ch"])
            for i, (h, x) in enumerate(zip(batch["ma"], batch["mb"], strict=True)):
                h, x = np.frombuffer(h.as_buffer(), K.U64), np.frombuffer(x.as_buffer(), K.U64)
                added, lacking = np.setdiff1d(x, h, assume_unique=True), np.setdiff1d(h, x, assume_unique=True)
                d, n = len(added) + len(lacking), len(x)
                any_ = max(1, -((few * n - percent * d) // percent))
                must = any_ if open_[i] else max(any_, -((few * n - all_ * d - few * len(h) - 1) // (2 * all_)))
                differ[i], sizes[i] = d, max(0, d - must + 1)
                tokens.append(np.concatenate([added, lacking])[: sizes[i]])
            which = pa.array(np.repeat(np.arange(batch.num_rows), sizes))
            flat = np.concatenate(tokens) if tokens else np.zeros(0, K.U64)
            rank = np.arange(len(flat)) - np.repeat(np.cumsum(sizes) - sizes, sizes) + 1
            rows = pa.RecordBatch.from_arrays([batch["hub"], batch["cls"], batch["n"], batch["component"], pa.array(open_), batch["nh"], pa.array(differ)], ["hub", "x", "nx", "cx", "open", "nh", "dx"])
            for at in range(0, len(flat), 1 << 16):
                part = rows.take(which.slice(at, 1 << 16))
                yield pa.RecordBatch.from_arrays([*part.columns, signed_array(flat[at : at + (1 << 16)]), pa.array(rank[at : at + (1 << 16)])], [*part.schema.names, "token", "rank"])

    rows = _with_sets(groups, sets, "hub", "cls").select("hub", "cls", "n", "nh", "component", "ch", "ma", "mb")
    return rows.mapInArrow(run, "hub long, x long, nx long, cx long, open boolean, nh long, dx long, token long, rank long")


def components(links: DataFrame, label: DataFrame | None = None) -> DataFrame:
    """(cls, component) of every linked class, by the library's sweeps.

    ``label``: what earlier links have joined already.  These components go in as stars, or come back as they are where
    no link is new, so no link is swept twice.
    """
    edges = links.select(F.col("a").alias("src"), F.col("b").alias("dst"))
    if label is not None:
        if links.isEmpty():
            return label
        edges = edges.unionByName(label.select(F.col("cls").alias("src"), F.col("component").alias("dst")))
    options = labeler.Options(max_sweeps=200, shuffle_ids=False)
    return labeler.label_components(None, edges, variant="active", layout="split", options=options).labels.withColumnRenamed("id", "cls")


def labelled(members: DataFrame, label: DataFrame, key: str, name: str) -> DataFrame:
    """``members`` with the component of ``key`` (itself where it has no link) as ``name``."""
    return members.join(label.select(F.col("cls").alias(key), F.col("component").alias(name)), key, "left").withColumn(name, F.coalesce(name, key))


def candidates(groups: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """(a, b, ca, cb): the pairs of group members in different components that may be linked; none that is linked is left out.

    ``groups``: hub, cls, n, nh (set sizes), component, ch (of the hub).  Let D(x) hold what is in the set of x or of the
    hub but not in both, and e(x) = A * |D(x)| - B * |x| with A = 100 + percent, B = 100 - percent.  Two sets are linked
    exactly if A times what differs between them is at most B * (|x| + |y|), so D(x) and D(y) share at least
    (e(x) + e(y)) / 2A.  One of a pair in two components is not linked with the hub, so its e is above B * |hub|; and what
    differs from the hub differs in number by no more than x and y differ, so at least |D(x)| - B * |x| / percent is
    shared.  With all shingles of a group in one order, two that share so many share one among the first
    |D| - (what must be shared) + 1 of either.  As added shingles come first, copies changed each on its own meet nobody.
    """
    few, all_ = 100 - percent, 100 + percent
    rows = runtime.cut(differences(groups, sets, percent).withColumn("ex", all_ * F.col("dx") - few * F.col("nx")), "differences")
    must = F.greatest(F.lit(1), F.ceil((percent * F.col("dx") - few * F.col("nx")) / percent), F.ceil((few * F.col("nh") + 1 + F.col("ex")) / (2 * all_)))
    right = rows.filter(F.col("rank") <= F.col("dx") - must + 1).select("hub", "token", *[F.col(c).alias(n) for c, n in (("x", "y"), ("nx", "ny"), ("ex", "ey"), ("dx", "dy"), ("rank", "ry"), ("cx", "cy"))])
    left = rows.filter("open").select("hub", "token", "x", "nx", "ex", "dx", "rank", "cx")
    need = F.ceil((F.col("ex") + F.col("ey")) / (2 * all_))
    near = (F.col("rank") <= F.col("dx") - need + 1) & (F.col("ry") <= F.col("dy") - need + 1)
    met = left.join(right, ["hub", "token"]).filter((F.col("cx") != F.col("cy")) & (100 * F.least("nx", "ny") >= percent * F.greatest("nx", "ny")) & near)
    low = F.col("x") < F.col("y")
    return met.select(F.when(low, F.col("x")).otherwise(F.col("y")).alias("a"), F.when(low, F.col("y")).otherwise(F.col("x")).alias("b"), F.least("cx", "cy").alias("ca"), F.greatest("cx", "cy").alias("cb")).distinct()


def class_links(classes: DataFrame, docs: DataFrame, size: int, percent: int) -> tuple[DataFrame | None, DataFrame | None]:
    """(label, links): verified links (a, b) and what others have joined before, which join all classes linked with
    ``percent`` similarity; None for links if no more are to come, for both where no bucket is shared."""
    buckets = classes.select("cls", "n", F.posexplode("bands").alias("band", "mark")).select(F.xxhash64("band", "mark").alias("bucket"), "cls", "n")
    shared = buckets.groupBy("bucket").agg(F.count(F.lit(1)).alias("size")).filter("size > 1")
    held = runtime.cut(buckets.join(shared, "bucket"), "held")
    central = held.groupBy("cls").agg(F.sum("size").alias("central"))
    members = runtime.cut(held.join(central, "cls"), "members")
    if members.isEmpty():
        return None, None
    sets = runtime.cut(full_sets(docs, classes.select("doc_id", "s1", "s2", "cls").join(central.select("cls"), "cls", "left_semi"), size), "sets")
    label = None
    for turn in range(STARS):
        top = members.groupBy("bucket").agg(F.max(F.struct("central", (-F.col("cls")).alias("order"), "cls", "n", *(["component"] if turn else []))).alias("h"))
        hub = top.select("bucket", F.col("h.cls").alias("hub"), F.col("h.n").alias("nh"))
        star = members.join(hub, "bucket").filter("cls <> hub")
        if not turn:
            # of buckets with two members nothing is left after the star
            groups = runtime.cut(star.groupBy("hub", "cls").agg(F.first("n").alias("n"), F.first("nh").alias("nh"), F.max("size").alias("size")), "stars")
            star = groups
        pairs = star.filter(100 * F.least("nh", "n") >= percent * F.greatest("nh", "n")).select(F.least("hub", "cls").alias("a"), F.greatest("hub", "cls").alias("b")).distinct()
        label = runtime.cut(components(runtime.cut(verified(pairs, sets, percent), f"links-{turn}"), label), f"labels-{turn}")
        if turn + 1 < STARS:
            # what its hub did not take gets one more star of its own
            ends = labelled(labelled(members.join(hub, "bucket").filter("cls <> hub and size > 2"), label, "cls", "component"), label, "hub", "ch")
            members = runtime.cut(ends.filter("component <> ch").select("bucket", "cls", "n", "size", "central", "component"), f"open-{turn}")
            if members.isEmpty():
                return label, None
    groups = labelled(labelled(groups.filter("size > 2").drop("size"), label, "cls", "component"), label, "hub", "ch")
    open_ = groups.groupBy("hub").agg(F.min("component").alias("lo"), F.max("component").alias("hi")).filter("lo < hi").select("hub")
    groups = runtime.cut(groups.join(open_, "hub"), "groups")
    if groups.isEmpty():
        return label, None
    met = runtime.cut(candidates(groups, sets, percent), "candidates")
    # one pair of two components is enough to join them: the first, then what these did not join
    first = met.groupBy("ca", "cb").agg(F.min(F.struct("a", "b")).alias("p")).select("p.a", "p.b")
    joined = runtime.cut(verified(first, sets, percent), "links-first")
    if joined.isEmpty():
        rest = met.select("a", "b").join(first, ["a", "b"], "left_anti")
    else:
        label = runtime.cut(components(joined, label), "labels-first")
        rest = labelled(labelled(met, label, "a", "la"), label, "b", "lb").filter("la <> lb").select("a", "b")
    return label, runtime.cut(verified(rest, sets, percent), "links-rest")


def near_duplicates(docs: DataFrame, size: int = SHINGLE, percent: int = PERCENT) -> DataFrame:
    """doc_id, n_shingles, component_id, kept of every row of ``docs``; doc_id must be an integer column.

    component_id is the smallest doc_id reachable over links of ``percent`` similar sets; kept marks that document.
    """
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    signed = runtime.cut(signatures(docs, size), "signatures")
    filled = signed.filter("doc_id is not null and n_shingles > 0")
    held = runtime.cut(filled.groupBy("s1", "s2").agg(F.min("doc_id").alias("doc_id"), F.first("n_shingles").alias("n"), F.first("bands").alias("bands")), "classes")
    # a class is named by its smallest document, or by its fingerprint where that document has several sets
    again = held.groupBy("doc_id").agg(F.count(F.lit(1)).alias("sets")).filter("sets > 1")
    classes = held.join(again, "doc_id", "left").withColumn("cls", F.when(F.col("sets").isNull(), F.col("doc_id")).otherwise(F.xxhash64("s1", "s2"))).drop("sets")
    label, links = class_links(classes, docs, size, percent)
    # texts of one id are one document, so their classes belong together
    several = filled.select("doc_id", "s1", "s2").join(filled.groupBy("doc_id").agg(F.min("s1").alias("lo"), F.max("s1").alias("hi")).filter("lo < hi").select("doc_id"), "doc_id")
    several = runtime.cut(several.join(classes.select("s1", "s2", "cls"), ["s1", "s2"]).select("doc_id", "cls").distinct(), "several")
    if label is None or not several.isEmpty():
        own = several.join(several.groupBy("doc_id").agg(F.min("cls").alias("a")), "doc_id").select("a", F.col("cls").alias("b")).filter("a <> b").distinct()
        links = own if links is None else links.unionByName(own)
    if links is not None:
        label = runtime.cut(components(links, label), "labels")
    of_class = labelled(classes.select("cls", "doc_id", "s1", "s2"), label, "cls", "component")
    least = of_class.groupBy("component").agg(F.min("doc_id").alias("component_id"))
    known = runtime.cut(of_class.join(least, "component").select("s1", "s2", "cls", "component_id"), "known")
    of_id = several.join(known, "cls").groupBy("doc_id").agg(F.min("component_id").alias("id_component"))
    ended = signed.select("doc_id", "n_shingles", "s1", "s2").join(known.drop("cls"), ["s1", "s2"], "left").join(of_id, "doc_id", "left")
    ended = ended.withColumn("component_id", F.when(F.col("n_shingles") > 0, F.col("component_id")))
    group = F.coalesce("id_component", "component_id", "doc_id")
    return ended.select("doc_id", "n_shingles", F.when(F.col("doc_id").isNotNull(), group).alias("component_id"), F.coalesce(group == F.col("doc_id"), F.lit(True)).alias("kept"))


def clean_corpus(docs: DataFrame) -> DataFrame:
    """One document of each near-duplicate group, five-word shingles, in the columns of ``docs``; repeated ids give one row.

    Of rows with one id that with the smallest hash of all its columns stays.
    """
    kept = near_duplicates(docs.select("doc_id", "text")).filter("kept and doc_id is not null").select("doc_id").distinct()
    plain = [c for c, kind in docs.dtypes if "map<" not in kind and "variant" not in kind]
    order = F.xxhash64(*[F.col(f"`{c}`") for c in plain])
    first = docs.filter("doc_id is not null").groupBy("doc_id").agg(F.min(order).alias("order__")).join(kept, "doc_id")
    first = first.select(F.col("doc_id").alias("doc_id__"), "order__")
    rows = docs.join(first, (docs["doc_id"] == first["doc_id__"]) & (order == first["order__"]), "left_semi")
    return rows.dropDuplicates(["doc_id"]).unionByName(docs.filter("doc_id is null"))


def op8_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(runtime.table(spark, sf_dir, "documents"), size=2)


OP8_SQL = f"""
with recursive d as (select doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x20\\x09-\\x0D]+') as words from documents),
t as (select doc_id, unnest(words) as word, unnest(range(len(words))) as pos, len(words) as n from d),
shingles as (select distinct doc_id, shingle
    from (select doc_id, pos, n, word || coalesce(' ' || lead(word) over (partition by doc_id order by pos), '') as shingle from t) where pos + 1 < n or n = 1),
sizes as (select doc_id, count(*) as n from shingles group by doc_id),
shared as (select x.doc_id as a, y.doc_id as b, count(*) as both_ from shingles x join shingles y on x.shingle = y.shingle and x.doc_id < y.doc_id group by all),
pairs as (select a, b from shared join sizes x on x.doc_id = a join sizes y on y.doc_id = b where 100 * both_ >= {PERCENT} * (x.n + y.n - both_)),
links as (select a, b from pairs union all select b, a from pairs),
reached as (select doc_id as a, doc_id as b from d union select reached.a, links.b from reached join links on links.a = reached.b),
least_ as (select a as doc_id, min(b) as component_id from reached group by a)
select doc_id, coalesce(n, 0)::bigint as n_shingles, component_id, doc_id = component_id as kept from d left join sizes using (doc_id) join least_ using (doc_id)
"""
