"""Letters, reads and k-mers as column expressions."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from readbins.functions import runs
from readbins.functions.runs import ALPHABET, CYCLE

#: Ids a document has for its reads: texts of up to ten thousand million letters.
ROOM = 1 << 28


def letters(text: Column) -> Column:
    """Text reduced to four letters: ASCII letters only, stripped before lower-casing, mapped cyclically."""
    stripped = F.regexp_replace(F.coalesce(text, F.lit("")), "[^A-Za-z]", "")
    return F.translate(F.lower(stripped), "abcdefghijklmnopqrstuvwxyz", CYCLE)


def cut_reads(docs: DataFrame, length: int | Column = 100, step: int | Column = 60, with_start: bool = False, room: int = ROOM) -> DataFrame:
    """READS: overlapping windows of a document's letters; read_id = doc_id * room + number.

    Where the last full step leaves letters over, one more window ends at the text's end.  ``with_start``: also the place
    of each read.  Fails where a document has more than ``room`` reads, as ids would run into the next document's.
    """
    size, hop = (F.lit(x) if isinstance(x, int) else x for x in (length, step))
    cut = runs.cut(docs.select(F.col("doc_id").cast("long").alias("origin"), F.coalesce("text", F.lit("")).alias("text"), size.cast("long").alias("size"), hop.cast("long").alias("hop")))
    number = F.when(F.col("j") < room, F.col("j")).otherwise(F.raise_error(F.lit(f"a document has more than {room} reads")))
    return cut.select((F.col("origin") * room + number).cast("long").alias("read_id"), "seq", "origin", *(["start"] if with_start else []))


def pack(kmer: Column) -> Column:
    """Two bits per letter in one 62-bit number (at most 31 letters)."""
    return F.conv(F.translate(kmer, ALPHABET, "0123"), 4, 10).cast("long")


def unpack(packed: Column, k: int) -> Column:
    return F.translate(F.lpad(F.conv(packed.cast("string"), 10, 4), k, "0"), "0123", ALPHABET)


def reverse_complement(seq: Column) -> Column:
    return F.reverse(F.translate(seq, ALPHABET, "TGCA"))


def kmer_strings(reads: DataFrame, k: int = 31, canonical: bool = False) -> DataFrame:
    """(read_id, pos, kmer) of every k-letter substring made of the four letters only."""
    long_enough = reads.filter(F.length("seq") >= k)
    at = long_enough.select("read_id", "seq", F.explode(F.sequence(F.lit(1), F.length("seq") - k + 1)).alias("pos"))
    out = at.select("read_id", "pos", F.expr(f"substring(seq, pos, {k})").alias("kmer")).filter(~F.col("kmer").rlike("[^ACGT]"))
    if canonical:
        out = out.withColumn("kmer", F.least("kmer", reverse_complement(F.col("kmer"))))
    return out


def packed_kmers(seq: Column, k: int) -> Column:
    """array<long> of the packed k-mers of a read in order; -1 for one with other letters.

    Letters become digits once a read; the test for other letters is made once a read too, and only reads that have some
    test each k-mer.
    """
    digits = F.translate(seq, ALPHABET, "0123")
    at = F.sequence(F.lit(1), F.length(seq) - k + 1)
    number = lambda d, i: F.conv(F.substring(d, i, F.lit(k)), 4, 10).cast("long")

    def of(d: Column) -> Column:
        odd = F.transform(at, lambda i: F.when(F.substring(d, i, F.lit(k)).rlike("[^0123]"), F.lit(-1).cast("long")).otherwise(number(d, i)))
        return F.when(d.rlike("[^0123]"), odd).otherwise(F.transform(at, lambda i: number(d, i)))

    return F.transform(F.array(digits), of)[0]


def kmer_occurrences(reads: DataFrame, k: int = 31) -> DataFrame:
    """(read_id, kmer) of every occurrence, packed."""
    return reads.filter(F.length("seq") >= k).select("read_id", F.explode(packed_kmers(F.col("seq"), k)).alias("kmer")).filter("kmer >= 0")


def kmers(reads: DataFrame, k: int = 31, canonical: bool = False, max_kmer_freq: int | None = None, unique_ids: bool = True) -> DataFrame:
    """KMERS: distinct (read_id, packed k-mer), made distinct within the read, so nothing is shuffled for it.

    ``unique_ids``: a read_id is one row.  ``max_kmer_freq`` drops ultra-frequent k-mers, which changes components.
    """
    if not 1 <= k <= 31:
        raise ValueError("k must be 1..31")
    held = reads.filter(F.length("seq") >= k)
    if canonical:
        out = kmer_strings(reads, k, True).select("read_id", pack(F.col("kmer")).alias("kmer")).distinct()
    else:
        out = held.select("read_id", F.explode(F.array_distinct(packed_kmers(F.col("seq"), k))).alias("kmer"))
        # ids that are given twice make their k-mers twice
        out = out.filter("kmer >= 0") if unique_ids else out.filter("kmer >= 0").distinct()
    if max_kmer_freq:
        rare = out.groupBy("kmer").count().filter(F.col("count") <= max_kmer_freq).select("kmer")
        out = out.join(rare, "kmer").select("read_id", "kmer")
    return out


def kmer_runs(reads: DataFrame, k: int = 31) -> DataFrame:
    """The distinct (read_id, k-mer) as runs in blocks, which ``graphs``, ``triples`` and ``binning.bin_runs`` take in place
    of rows."""
    return runs.split_runs(reads, k, True)


def joined_runs(reads: DataFrame, k: int = 31) -> DataFrame:
    """Like ``kmer_runs``, with reads that share k-mers within a chunk of reads under one name, the smallest of them."""
    return runs.split_runs(reads, k, True, "reads")


def whole_texts(docs: DataFrame) -> DataFrame:
    """READS with whole documents as reads: (read_id, seq), ids of documents."""
    held = docs.select(F.col("doc_id").cast("long").alias("origin"), F.coalesce("text", F.lit("")).alias("text"), F.lit(1 << 40).alias("size"), F.lit(1 << 40).alias("hop"))
    return runs.cut(held).select(F.col("origin").alias("read_id"), "seq")


def char_grams(docs: DataFrame, k: int = 31) -> DataFrame:
    """(read_id, kmer) with whole documents as reads."""
    return kmers(whole_texts(docs), k)


def word_grams(texts: DataFrame, key: str = "doc_id", k: int = 8) -> DataFrame:
    """Distinct (read_id, kmer) of hashed runs of k words, lower-case, split at spaces, tabs and line ends."""
    words = F.filter(F.split(F.lower(F.coalesce("text", F.lit(""))), "[ \\n\\r\\t]+"), lambda w: w != "")
    held = texts.select(F.col(key).alias("read_id"), words.alias("w")).filter(F.size("w") >= k)
    cut = held.select("read_id", "w", F.explode(F.sequence(F.lit(1), F.size("w") - k + 1)).alias("i"))
    return cut.select("read_id", F.xxhash64(F.slice("w", F.col("i"), k)).alias("kmer")).distinct()
