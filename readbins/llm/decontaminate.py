"""Benchmark decontamination by template canonicalisation.  DataFrame functions only.

Numbers, the units behind them, and names (capitalised words) become typed placeholders that remember their value; what is
left are lower-case words.  Where a capital may be due to the place (at the start of a text, sentence or line, behind a
quote, bracket or number), the word is read both as a name and as a word, and so is every capitalised word, so what stands
before a passage does not matter.  Windows of ``WINDOW`` template tokens are hashed in each reading and joined with those
of the benchmark items.  Matching windows of a document and an item are put together by diagonal; a run long enough, or the
whole of a short item, is a leak if its slots are consistent: each value of the item is filled by one and the same value
everywhere.  So the same question with other numbers, names or units is caught, and a chance meeting of templates is not.

The benchmark is the stated query set.  Its distinct window hashes are broadcast while they number at most
``BROADCAST_ROWS`` (16 MB); beyond that they are joined by shuffle.

Cases: NULL or empty texts match nothing.  Items shorter than a window are matched as a whole from ``SHORTEST`` tokens on;
still shorter ones and items of placeholders only match nothing.  Repeated rows each count; items of one id and
different texts are items of their own, reported under that id.  An empty
table on either side gives no leak.  Further columns pass ``clean_corpus`` whatever their names.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from readbins import runtime

WINDOW, SHORTEST, LITERALS = 8, 4, 3
#: Windows on one diagonal that make a leak (or all windows of a shorter item).
RUN = 4
BROADCAST_ROWS = 1_000_000
#: Units that count as such behind a number.
UNITS = ["km", "m", "cm", "mm", "mi", "ft", "in", "kg", "g", "mg", "lb", "oz", "t", "l", "ml", "s", "ms", "min", "h", "hours", "minutes", "seconds", "days", "years", "meters", "metres", "miles", "feet", "inches", "grams", "kilograms", "pounds", "liters", "litres", "dollars", "euros", "percent", "degrees"]
#: Fixed value: words that are no names where they are capitalised.
PLAIN = "The An In On At If It Its He She They We You This That These Those There What Which Who Whom Whose When Where Why How And But Or So Then For From To Of With By As After Before While During Each Every Some Any All Both No Not One Two Three Is Are Was Were Do Does Did Can Could Would Should Must Has Have Had Let His Her Their My Our Your".split()
MARK = "\u0001"
READINGS = 3
WINDOWS = "array<struct<pos:int,size:int,reading:int,mark:bigint>>"


def template_tokens(text: Column) -> Column:
    """Lower-case words and placeholders ``#num``, ``#unit``, ``#name``, ``#head``, each placeholder with its value behind a mark.

    ``#head`` is a capitalised word that may be capitalised only for its place: a name or any word.  Each pattern starts
    with what few characters pass, so most places cost one test.
    """
    t = F.translate(F.coalesce(text, F.lit("")), MARK + "#", "  ")
    t = F.regexp_replace(t, r"\p{N}+(?:[.,]\p{N}+)*", f" #num{MARK}$0 ")
    t = F.regexp_replace(t, rf"(\p{{N}} {{1,2}})({'|'.join(UNITS)})(?!\p{{L}})", f"$1#unit{MARK}$2")
    t = F.regexp_replace(t, rf"(?=\p{{Lu}}\p{{Ll}})(?<![\p{{L}}{MARK}])(?!(?:{'|'.join(PLAIN)})(?!\p{{L}}))\p{{L}}+", f"#head{MARK}$0")
    t = F.lower(F.regexp_replace(t, r"#head(?<=[\p{L},;:] #head)", "#name"))
    return F.regexp_extract_all(t, F.lit(rf"\p{{L}}+|#(?:name|head){MARK}\p{{L}}+|#[a-z]+{MARK}[\p{{L}}\p{{N}}.,]*[\p{{L}}\p{{N}}]"), F.lit(0))


def value_of(token: Column) -> Column:
    return F.substring_index(token, MARK, -1)


def type_of(token: Column) -> Column:
    """Placeholder or word; a head counts as a name."""
    kind = F.substring_index(token, MARK, 1)
    return F.when(F.startswith(token, F.lit("#")), F.when(kind == "#head", "#name").otherwise(kind)).otherwise(token)


def readings(token: Column) -> list[Column]:
    """The token's type if every capitalised word is a name, if heads are words, and if all are words."""
    marked, head, name = (F.startswith(token, F.lit(x)) for x in ("#", "#head", "#name"))
    as_word = lambda which: F.when(marked, F.when(which, value_of(token)).otherwise(type_of(token))).otherwise(token)
    return [type_of(token), as_word(head), as_word(head | name)]


def hashed(k: int) -> Callable[[Column], Column]:
    return lambda x: F.xxhash64(readings(x)[k])


def literal(k: int) -> Callable[[Column], Column]:
    return lambda x: ~F.startswith(readings(x)[k], F.lit("#"))


def near(places: Column, size: int, last: Column) -> Column:
    """Starts, up to ``last``, of the windows that hold one of the ascending ``places``, once each."""
    before = F.concat(F.array(F.lit(-1)), F.slice(places, 1, F.greatest(F.size(places) - 1, F.lit(0))))

    def starts(p: Column, q: Column) -> Column:
        low, high = F.greatest(p - size + 1, q + 1, F.lit(0)), F.least(p, last)
        return F.when(low <= high, F.sequence(low, high)).otherwise(F.array().cast("array<int>"))

    return F.when(F.size(places) > 0, F.flatten(F.zip_with(places, before, starts))).otherwise(F.array().cast("array<int>"))


def window_hashes(tokens: Column, sizes: list[int]) -> Column:
    """array<struct<pos, size, reading, mark>> of all windows of all ``sizes``.

    Readings differ only in windows that hold a capitalised word: every window is hashed in the first reading, those with
    a name or a head in the last, those with a name in the middle one, which else equals one of the others.
    """

    def of(size: int) -> Column:
        def at(h: Column) -> Column:
            last = F.size(h["h0"]) - size

            def marks(k: int, starts: Column) -> Column:
                return F.transform(starts, lambda i: F.struct(i.alias("pos"), F.lit(size).alias("size"), F.lit(k).alias("reading"), F.xxhash64(F.lit(size), *[F.get(h[f"h{k}"], i + j) for j in range(size)]).alias("mark")))

            every = F.sequence(F.lit(0), last)
            return F.when(last >= 0, F.concat(marks(0, every), marks(2, near(h["capitals"], size, last)), marks(1, near(h["names"], size, last)))).otherwise(F.array().cast(WINDOWS))

        def places(h: Column) -> Column:
            capitals = F.filter(F.sequence(F.lit(0), F.greatest(F.size(h["h0"]) - 1, F.lit(0))), lambda i: F.get(h["h0"], i) != F.get(h["h2"], i))
            return F.struct(h["h0"].alias("h0"), h["h1"].alias("h1"), h["h2"].alias("h2"), capitals.alias("capitals"), F.filter(capitals, lambda i: F.get(h["h1"], i) != F.get(h["h2"], i)).alias("names"))

        # one-element arrays bind what is used again and again to a variable
        hashes = F.array(F.struct(*[F.transform(tokens, hashed(k)).alias(f"h{k}") for k in range(READINGS)]))
        return F.transform(F.transform(hashes, places), at)[0]

    return F.flatten(F.array(*[of(s) for s in sizes])) if len(sizes) > 1 else of(sizes[0])


def keyed(docs: DataFrame) -> DataFrame:
    return docs.select("doc_id", F.hash("text").alias("text_hash"), "text").filter("text is not null")


def leaks(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, run: int = RUN) -> DataFrame:
    """doc_id, text_hash, item_id, windows, item_windows, n_slots, reparameterised of every leak."""
    items = benchmark.filter("text is not null").select("item_id", F.xxhash64("item_id", "text").alias("item_key"), template_tokens(F.col("text")).alias("item_tokens")).dropDuplicates(["item_id", "item_key"])
    items = runtime.cut(items.withColumn("size", F.least(F.size("item_tokens"), F.lit(window))).filter(F.col("size") >= SHORTEST), "items")
    sizes = sorted(r[0] for r in items.select("size").distinct().collect()) or [window]
    by_size = [items.filter(F.col("size") == s).withColumn("w", F.explode(window_hashes(F.col("item_tokens"), [s]))) for s in sizes]
    marks = by_size[0]
    for more in by_size[1:]:
        marks = marks.unionByName(more)
    here = F.slice("item_tokens", F.col("w.pos") + 1, F.col("w.size"))
    literals = F.array(*[F.size(F.filter(here, literal(k))) for k in range(READINGS)])
    marks = marks.filter(F.get(literals, F.col("w.reading")) >= LITERALS)
    marks = marks.select("item_key", F.col("w.mark").alias("mark"), F.col("w.pos").alias("item_pos")).distinct()
    marks = runtime.cut(marks.join(marks.groupBy("item_key").agg(F.countDistinct("item_pos").alias("item_windows")), "item_key"), "item-windows")
    wanted = marks.select("mark").distinct()
    if wanted.count() <= BROADCAST_ROWS:
        wanted = F.broadcast(wanted)
    windows = keyed(docs).select("doc_id", "text_hash", template_tokens(F.col("text")).alias("tokens")).select("doc_id", "text_hash", F.explode(window_hashes(F.col("tokens"), sizes)).alias("w"))
    hits = runtime.cut(windows.select("doc_id", "text_hash", F.col("w.pos").alias("pos"), F.col("w.mark").alias("mark")).join(wanted, "mark"), "window-hits")
    pairs = hits.join(marks.select("mark", "item_key", "item_windows", "item_pos"), "mark").withColumn("diagonal", F.col("pos") - F.col("item_pos"))
    group = ["doc_id", "text_hash", "item_key", "diagonal"]
    runs = pairs.groupBy(*group).agg(F.countDistinct("item_pos").cast("long").alias("windows"), F.max("item_windows").cast("long").alias("item_windows"), F.min("item_pos").alias("first"), F.max("item_pos").alias("last"))
    runs = runtime.cut(runs.filter(F.col("windows") >= F.least(F.lit(run), F.col("item_windows"))), "runs")
    return slot_check(docs, items, runs)


def slot_check(docs: DataFrame, items: DataFrame, runs: DataFrame) -> DataFrame:
    """Runs whose slots are filled consistently, the best of each document and item."""
    picked = runs.groupBy("doc_id", "text_hash").agg(F.collect_list(F.struct("item_key", "diagonal", "windows", "item_windows", "first", "last")).alias("runs"))
    picked = picked.withColumnsRenamed({"doc_id": "doc_id__", "text_hash": "text_hash__"})
    texts = keyed(docs)
    held = texts.join(picked, texts["doc_id"].eqNullSafe(picked["doc_id__"]) & (texts["text_hash"] == picked["text_hash__"])).drop("doc_id__", "text_hash__")
    held = held.select("doc_id", "text_hash", template_tokens(F.col("text")).alias("tokens"), F.explode("runs").alias("r"))
    reach = F.col("r.last") - F.col("r.first")
    held = held.join(items.select("item_id", "item_key", "item_tokens", "size"), F.col("r.item_key") == F.col("item_key"))
    length = reach + F.col("size")
    both = F.arrays_zip(F.slice("item_tokens", F.col("r.first") + 1, length).alias("a"), F.slice("tokens", F.col("r.first") + F.col("r.diagonal") + 1, length).alias("b"))
    filled = F.filter(both, lambda z: F.startswith(z["a"], F.lit("#")) & (type_of(z["a"]) == type_of(z["b"])))
    slots = F.array_distinct(F.transform(filled, lambda z: F.struct(type_of(z["a"]).alias("kind"), value_of(z["a"]).alias("a"), value_of(z["b"]).alias("b"))))
    held = held.withColumn("slots", slots).withColumn("same", F.size(F.array_distinct(F.transform("slots", lambda z: F.struct(z["kind"], z["a"])))) == F.size("slots"))
    held = held.filter("same").withColumn("changed", F.exists("slots", lambda z: z["a"] != z["b"]))
    best = F.max(F.struct(F.col("r.windows").alias("windows"), F.col("r.item_windows").alias("item_windows"), F.size("slots").alias("n_slots"), F.col("changed").alias("reparameterised"))).alias("best")
    return held.groupBy("doc_id", "text_hash", "item_id").agg(best).select("doc_id", "text_hash", "item_id", "best.*")


def clean_corpus(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """``docs`` without the documents that leak an item."""
    rows = docs.select("doc_id", F.hash("text").alias("text_hash"), F.struct(*docs.columns).alias("row"))
    found = leaks(docs.select("doc_id", "text"), benchmark).select(F.col("doc_id").alias("doc_id__"), F.col("text_hash").alias("text_hash__")).distinct()
    kept = rows.join(found, rows["doc_id"].eqNullSafe(found["doc_id__"]) & (rows["text_hash"] == found["text_hash__"]), "left_anti")
    return kept.select(*[F.col(f"row.`{c}`").alias(c) for c in docs.columns])


def op3_template_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = runtime.table(spark, sf_dir, "documents").select("doc_id", "text")
    return leaks(docs, runtime.table(spark, sf_dir, "benchmark")).drop("text_hash")
