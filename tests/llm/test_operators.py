import collections
import hashlib
import io
import math
import random
import re

import numpy as np
import pytest
from pyspark.sql import functions as F

from readbins import runtime
from readbins.llm import decontaminate, frames, langid, lpf, maxent, minhash, mixing, quality, substring_index, token_rollup, warc
from readbins.llm.queries import ORACLES, QUERIES
from tests.helpers import rows_of_spark, rows_of_sql, union_find

WORD = re.compile(r"[^\x20\x09-\x0D]+")
DDL = "doc_id long, text string, lang string, source string, n_chars long, found string, row int, kept string, copies string, text_hash string, n_words string, size int, tokens int"


def sample_texts(seed=1, n=24):
    rng = random.Random(seed)
    vocabulary = ["".join(rng.choice("abcdeé") for _ in range(rng.randint(1, 4))) for _ in range(60)]
    passage = " ".join(rng.choice(vocabulary) for _ in range(60))
    out = [" ".join(rng.choice(vocabulary) for _ in range(rng.randint(0, 90))) for _ in range(n)]
    for i in (3, 5, 9):
        out[i] += "\n" + passage + "\t" + out[i][:20]
    out[7] = "ha " * 90
    out[11] = out[12] = out[13] = out[14] + " end"
    return out


def odd_docs(spark, extra=()):
    """NULLs in any column, empty and long texts, repeated rows, ties, and columns whose names clash."""
    texts = sample_texts()
    rows = [(i, t, "en", "s1" if i % 3 else None, len(t), "x", 1, "y", "z", "h", "w", 2, 3) for i, t in enumerate(texts)]
    rows += [(100, None, None, None, None, None, None, None, None, None, None, None, None), (101, "", "de", "s2", 0, "x", 1, "y", "z", "h", "w", 2, 3), (102, " \t\n ", "de", "s2", 4, "x", 1, "y", "z", "h", "w", 2, 3)]
    rows += [(None, texts[3], "fr", "s3", 5, "x", 1, "y", "z", "h", "w", 2, 3), rows[5], rows[5], *extra]
    return spark.createDataFrame(rows, DDL)


def empty(spark):
    return spark.createDataFrame([], DDL)


def covered_units(texts, width):
    """Which units of each text lie in a window that starts twice or more among all texts."""
    seen = collections.Counter(tuple(t[j : j + width]) for t in texts for j in range(len(t) - width + 1))
    out = []
    for t in texts:
        mask = [False] * len(t)
        for j in range(len(t) - width + 1):
            if seen[tuple(t[j : j + width])] > 1:
                mask[j : j + width] = [True] * width
        out.append(mask)
    return out


def test_substring_dedup_is_exact(spark):
    docs = odd_docs(spark)
    texts = [WORD.findall(r.text or "") for r in docs.collect()]
    want = collections.Counter()
    for r, words, mask in zip(docs.collect(), texts, covered_units(texts, 6), strict=True):
        want[(r.doc_id, len(words), sum(mask), " ".join(w for w, m in zip(words, mask, strict=True) if not m))] += 1
    got = substring_index.substring_dedup(docs, window=6, gram=3, batches=3).collect()
    assert collections.Counter((r.doc_id, r.n_words, r.n_removed, r.kept_text) for r in got) == want
    assert all(sum(s.end - s.start for s in r.removed) == r.n_removed for r in got)
    cleaned = substring_index.clean_corpus(docs, 6, 3)
    assert cleaned.columns == docs.columns
    assert cleaned.count() == sum(n for (_, words, gone, _), n in want.items() if words > gone)
    assert substring_index.substring_dedup(empty(spark)).count() == 0


def test_index_batches_are_idempotent(spark):
    index = substring_index.FingerprintIndex(spark, buckets=2)
    docs = odd_docs(spark)
    assert index.append(docs, "a") and index.append(docs, "a") is None
    run = index.append(docs, "b")
    assert index.probe(run).count() > 0
    before = sorted(map(tuple, index.keys().collect()))
    index = substring_index.FingerprintIndex(spark, name=index.name)
    assert index.buckets == 2 and len(index.runs) == 2 and index.append(docs, "b") is None
    index.compact()
    index = substring_index.FingerprintIndex(spark, name=index.name)
    assert len(index.runs) == 1 and sorted(map(tuple, index.keys().collect())) == before and index.append(docs, "a") is None
    index.drop()
    assert not [t.name for t in spark.catalog.listTables() if t.name.startswith("substring_index_")]


@pytest.mark.parametrize("hot", [10**6, 1])
def test_byte_dedup_is_exact(spark, hot):
    docs = odd_docs(spark).select("doc_id", "text")
    rows = docs.collect()
    raw = [(r.text or "").encode() for r in rows]
    want = collections.Counter()
    for r, b, mask in zip(rows, raw, covered_units(raw, 24), strict=True):
        want[(r.doc_id, len(b), sum(mask), bytes(x for x, m in zip(b, mask, strict=True) if not m))] += 1
    got = lpf.finish(lpf.mark_copies(docs, 24, 9, hot), 24, 9).collect()
    assert collections.Counter((r.doc_id, r.n_bytes, r.n_removed, bytes(r.kept)) for r in got) == want
    assert lpf.lpf_dedup(empty(spark)).count() == 0


def test_first_copy_stays(spark):
    docs = spark.createDataFrame([(1, "x" + "abcdefghij" * 3), (2, "abcdefghij" * 3 + "y"), (3, "short")], "doc_id long, text string")
    got = {r.doc_id: bytes(r.kept) for r in lpf.lpf_dedup(docs, 12, 5).collect()}
    assert got[3] == b"short" and got[2] == b"y" and got[1].startswith(b"xabcdefghij")


def test_matches_follow_suffix_order(monkeypatch):
    """Matches hold whatever the window hash says: here all windows have one hash."""
    monkeypatch.setattr(lpf.K.Prefix, "spans", lambda self, starts, ends: np.zeros(len(starts), np.uint64))
    rng = random.Random(5)
    for span in (5, 6, 8):
        parts = [bytes(rng.choice(b"ab") for _ in range(rng.randint(span, 20))) for _ in range(12)]
        parts += [parts[0], b"z" * (span + 3), b"xy" * span]
        known = np.array([i in (0, 12) for i in range(len(parts))])
        bounds = np.cumsum([0, *map(len, parts)])
        got = lpf.match_block(np.frombuffer(b"".join(parts), np.uint8), bounds, np.zeros(len(parts), np.int64), known, span)
        seen = collections.Counter(p[j : j + span] for p in parts for j in range(len(p) - span + 1))
        want = [(i, j) for i, p in enumerate(parts) for j in range(len(p) - span + 1) if seen[p[j : j + span]] > 1 and not known[i]]
        assert list(zip(*(x.tolist() for x in got), strict=True)) == want


def test_factor_array():
    for text in (b"", b"a", b"abababab", b"mississippi", bytes(random.Random(3).choice(b"ab") for _ in range(80))):
        want = [max((next((k for k in range(len(text) - i + 1) if i + k == len(text) or text[i + k] != text[j + k])) for j in range(i)), default=0) for i in range(len(text))]
        assert lpf.lpf_array(text).tolist() == want


def test_quality_statistics_and_verdict(spark, sf):
    docs = odd_docs(spark)
    model = quality.fit(spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet"))
    for r in quality.quality_filter(docs.select("doc_id", "text"), model).collect():
        text = r.text or ""
        words, seen, dup = WORD.findall(text), set(), 0
        for line in text.split("\n"):
            if WORD.search(line):
                dup += line in seen
                seen.add(line)
        mask = covered_units([words], 8)[0]
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) == (len(words), sum(map(len, words)), len(re.findall(r"[#*$%&|<>]", text)), dup, sum(mask))
        assert r.base_failed == (len(words) < 20 or 100 * sum(mask) > 30 * len(words)) and not (r.base_failed and r.quality_kept)
    assert quality.clean_corpus(docs, spark.createDataFrame([], "doc_id long, quality int, toxic int")).columns == docs.columns
    labels = {r.doc_id: r for r in spark.read.parquet(f"{sf}/labels.parquet").collect()}
    kept = {r.doc_id: r.kept for r in QUERIES["op4_isolation_forest"](spark, sf).collect()}
    clean = [kept[i] for i, r in labels.items() if r.quality and not r.toxic]
    assert np.mean(clean) > 0.9


def test_quality_learns_from_all_labelled_rows(spark, monkeypatch):
    rng = random.Random(5)
    plain = [" ".join(rng.choice(("ein", "two", "trois", "vier", "five", "sieben")) for _ in range(30)) for _ in range(97)]
    rare = ["rare" + chr(97 + i // 26) + chr(97 + i % 26) for i in range(60)]
    # each rare word stands in three of the toxic texts, which lie far apart
    bad = {i * 50: f"{plain[i % 97]} {rare[i % 60]}" for i in range(180)}
    texts = {i: bad.get(i, plain[i % 97] + " x" * (i % 13) + "!" * (i % 7)) for i in range(10_000)}
    docs = spark.createDataFrame([*texts.items(), *[(1, texts[1])] * 3000, *[(20_000 + i, "nothing") for i in range(50)], (None, None)], "doc_id long, text string")
    labels = spark.createDataFrame([(i, int(i not in bad), int(i in bad)) for i in texts], "doc_id int, quality int, toxic int")
    model = quality.fit(docs, labels)
    assert model.words == rare
    assert quality.labelled_rows(docs, labels).count() == len(texts) + 3000
    seen = quality.labelled_statistics(quality.labelled_rows(docs, labels), model.lexicon)
    rows = seen.collect()
    assert len(rows) == len(texts) and sum(r.bad for r in rows) == len(bad)
    # every tree draws its own part of all rows, however often one is repeated
    draw = quality.Draw.of(len(texts) - len(bad), len(bad))
    x, members = quality.drawn_rows(seen, draw)
    assert 0.8 < members.sum() / (quality.SUBSAMPLE * quality.TREES) < 1.2 and members.any(axis=1).all()
    marks, is_bad = np.array([r.mark for r in rows]).view(np.uint64), np.array([r.bad for r in rows])
    drawn = draw.members(marks, is_bad)
    assert len(x) == drawn.any(axis=1).sum()
    # the threshold is the exact place among all clean rows, each judged by trees that did not draw it
    features = np.array([np.frombuffer(r.features) for r in rows])
    clean = ~is_bad & ~np.array([r.failed for r in rows])
    scores = np.sort(model.forest.scores(features, ~drawn)[clean])
    assert clean.sum() == len(texts) - len(bad) and model.threshold == scores[math.ceil(len(scores) * (1 - quality.CLEAN_LOSS)) - 1]
    one = np.flatnonzero(drawn.any(axis=1))[0]
    apart = quality.Forest(*(getattr(model.forest, n)[~drawn[one]] for n in ("feature", "split", "depth")), model.forest.levels)
    assert np.isclose(model.forest.scores(features[[one]], ~drawn[[one]])[0], apart.scores(features[[one]])[0])
    # ties, and ranges looked at one inside the other
    monkeypatch.setattr(quality, "HELD_SCORES", 1)
    values = [0.5] * 40 + [rng.uniform(0.3, 0.9) for _ in range(60)]
    bits = spark.createDataFrame([(int(b),) for b in np.array(values).view(np.int64)], "bits long")
    for share in (0.0, 0.3, 0.5, 0.996, 1.0):
        assert quality.at_share(bits, share) == sorted(values)[max(0, math.ceil(100 * share) - 1)]
    assert quality.at_share(bits.limit(0), 0.5) is None
    # few rows, and none at all
    few = quality.fit(docs.filter("doc_id in (1, 50)"), labels)
    assert few.threshold <= 1.0 and quality.quality_filter(docs.limit(5), few).count() == 5
    assert quality.fit(docs.limit(0), labels).forest is None


def brute_components(texts, size):
    sets = {}
    for i, t in texts.items():
        w = WORD.findall(re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
        sets[i] = {tuple(w[j : j + size]) for j in range(len(w) - size + 1)} or ({tuple(w)} if w else set())
    parent = {i: i for i in sets}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a in sets:
        for b in sets:
            if a < b and sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b]):
                x, y = find(a), find(b)
                parent[max(x, y)] = min(x, y)
    return {i: (len(s), find(i)) for i, s in sets.items()}


def test_near_duplicates_sweep_no_link_twice(spark, monkeypatch):
    rng, swept, label = random.Random(8), [], minhash.labeler.label_components

    def watched(vertices, edges, **given):
        swept.append(edges.count())
        return label(vertices, edges, **given)

    monkeypatch.setattr(minhash.labeler, "label_components", watched)
    texts = {}
    for i in range(12):
        words = [f"w{rng.randrange(10**6)}" for _ in range(60)]
        texts |= {3 * i: " ".join(words), 3 * i + 1: " ".join([*words, "end"]), 3 * i + 2: " ".join(words[:-1])}
    docs = spark.createDataFrame([*texts.items()], "doc_id long, text string")
    got = {r.doc_id: r.component_id for r in minhash.near_duplicates(docs, 2).collect()}
    assert got == {i: i // 3 * 3 for i in texts}
    # every class but one of each component has a link to it; one labelling is enough
    assert len(swept) == 1 and 24 <= swept[0] <= 36
    # an id with two texts joins their components, which go in as stars
    swept.clear()
    docs = docs.union(spark.createDataFrame([(0, texts[4])], docs.schema))
    got = {r.doc_id: r.component_id for r in minhash.near_duplicates(docs, 2).collect()}
    assert got == {i: 0 if i < 6 else i // 3 * 3 for i in texts} and len(swept) == 2


def test_near_duplicates_match_brute_force(spark):
    rng = random.Random(6)
    base = [str(rng.randrange(40)) for _ in range(120)]
    texts = {i: " ".join(w if rng.random() > 0.02 else "new" for w in base) for i in range(40)}
    texts |= {i: " ".join(str(rng.randrange(40)) for _ in range(rng.randrange(60))) for i in range(50, 70)} | {90: None, 91: "", 92: "One", 93: "one", 94: texts[1]}
    docs = spark.createDataFrame([(i, t) for i, t in texts.items()] + [(94, texts[94]), (None, "x y z")], "doc_id long, text string")
    got = minhash.near_duplicates(docs, size=2).collect()
    want = brute_components(texts, 2)
    assert len(got) == len(texts) + 2
    for r in got:
        if r.doc_id is None:
            assert r.component_id is None and r.kept
        else:
            assert (r.n_shingles, r.component_id) == want[r.doc_id] and r.kept == (r.component_id == r.doc_id)
    assert minhash.near_duplicates(empty(spark)).count() == 0
    assert minhash.clean_corpus(odd_docs(spark)).columns == odd_docs(spark).columns


def test_near_duplicates_with_repeated_ids_and_far_members(spark):
    """Texts of one id are one document; members that their hub does not take are linked with others all the same."""
    rng = random.Random(12)
    core = [f"w{i}" for i in range(60)]

    def changed(words, n, tag):
        words = list(words)
        for at in rng.sample(range(len(words)), n):
            words[at] = f"{tag}{at}"
        return words

    texts = [" ".join(changed(core, rng.randrange(5), f"a{i}x")) for i in range(30)]
    far = [changed(core, 4, f"f{i}x") for i in range(6)]
    texts += [" ".join(f) for f in far] + [" ".join(changed(f, 2, f"g{i}x")) for i, f in enumerate(far)]
    rows = [(i + 10, x) for i, x in enumerate(texts)] + [(1, "one quite different short text"), (1, texts[3]), (2, "one quite different short text"), (1, texts[3])]
    got = {}
    for r in minhash.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"), size=2).collect():
        assert got.setdefault(r.doc_id, r.component_id) == r.component_id and r.kept == (r.doc_id == r.component_id)
    alone = brute_components({-i - 1: x for i, (_, x) in enumerate(rows)}, 2)
    links = [(rows[-i - 1][0], rows[-c - 1][0]) for i, (_, c) in alone.items()]
    assert got == union_find([r[0] for r in rows], links)
    cleaned = minhash.clean_corpus(spark.createDataFrame(rows, "doc_id long, text string"))
    assert len({r.doc_id for r in cleaned.collect()}) == cleaned.count()


def test_copies_of_one_row_stay_linear(spark):
    """A row repeated a thousand times holds its packs once."""
    text = " ".join(f"w{i}" for i in range(120))
    docs = spark.range(1000).select(F.lit(7).cast("long").alias("doc_id"), F.lit(text).alias("text")).unionByName(spark.createDataFrame([(8, "alone")], "doc_id long, text string"))
    got = substring_index.substring_dedup(docs, 35, 8, batches=1)
    assert {(r.doc_id, r.n_words, r.n_removed) for r in got.collect()} == {(7, 120, 120), (8, 1, 0)} and got.count() == 1001


def test_templates_catch_other_numbers(spark):
    items = [(1, "A train travels 120 km in 3 hours and then rests while Anna counts 3 birds near the old station."), (2, "too short"), (3, None), (1, "Name the colour of the sky above the green hills at noon")]
    leak = items[0][1].replace("120", "75").replace("3", "5").replace("Anna", "Boris")
    broken = items[0][1].replace("3 hours", "5 hours").replace("3 birds", "9 birds")
    docs = [(1, "Intro words here. " + leak + " More."), (2, broken), (3, "nothing alike in this text at all, only words"), (4, None), (5, ""), (None, leak), (7, "so. " + items[3][1])]
    got = {(r.doc_id, r.item_id): r for r in decontaminate.leaks(spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")).collect()}
    assert set(got) == {(1, 1), (None, 1), (7, 1)}
    assert got[(1, 1)].reparameterised and got[(1, 1)].n_slots >= 3 and not got[(7, 1)].reparameterised
    none = spark.createDataFrame([], "item_id long, text string")
    assert decontaminate.leaks(odd_docs(spark), none).count() == 0
    assert decontaminate.clean_corpus(odd_docs(spark), none).count() == odd_docs(spark).count()
    assert decontaminate.leaks(empty(spark), spark.createDataFrame(items, "item_id long, text string")).count() == 0


def test_templates_whatever_stands_before(spark):
    items = [(1, "Alice buys 3 apples. Bob buys 5. Alice gives Bob 2 of them. Bob eats one and sells the rest."), (2, "Solve for the smaller side of this green triangle"), (3, "Count the coins that Anna keeps in 7 old wooden boxes")]
    other = "Carol buys 4 apples. Dave buys 9. Carol gives Dave 6 of them. Dave eats one and sells the rest."
    docs = [(1, "So: " + other), (2, f"\n({other})"), (3, "it said, " + items[1][1]), (4, items[1][1].lower()), (5, "1. " + items[1][1].upper()), (6, "please count the coins that Boris keeps in 8 old wooden boxes"), (7, other.replace("Dave eats", "Erik eats")), (8, "Calm words about nothing that any of the items would ever ask for")]
    got = {(r.doc_id, r.item_id): r for r in decontaminate.leaks(spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")).collect()}
    assert set(got) == {(1, 1), (2, 1), (3, 2), (4, 2), (5, 2), (6, 3)}
    assert got[(1, 1)].reparameterised and not got[(3, 2)].reparameterised


def test_mixing(spark, sf):
    assert rows_of_spark(QUERIES["op10_mixing"](spark, sf)) == rows_of_sql(sf, ORACLES["op10_mixing"])
    mixed = mixing.mixed_corpus(odd_docs(spark))
    assert set(mixed.columns) == set(odd_docs(spark).columns) and mixed.count() > 0
    assert mixing.mix(empty(spark)).count() == 0
    leaves = spark.createDataFrame([("a", "en", "x", 10), ("a", "en", "y", 1000), ("a", "de", "z", 1000), ("b", "en", "w", 1000)], "domain string, lang_leaf string, source_leaf string, tokens long")
    given = {r.source_leaf: r.given for r in mixing.leaf_budgets(leaves, target=400, max_epochs=1, domain_weights={"a": 1, "b": 1}, lang_weights={}).collect()}
    assert given == {"x": 10, "y": 90, "z": 100, "w": 200}


def test_token_rollup(spark):
    docs = odd_docs(spark).select("doc_id", "text", "source", "lang")
    rollup = token_rollup.TokenRollup(spark, tokenizers={"words-1": token_rollup.word_counter})
    assert rollup.totals().count() == 0
    assert rollup.apply("one", docs.withColumn("change", F.lit("insert"))) and not rollup.apply("one", docs.withColumn("change", F.lit("insert")))
    changes = spark.createDataFrame([("delete", 5, None, None, None), ("revise", 3, "just three words", "s9", "en"), ("delete", 777, None, None, None)], "change string, doc_id long, text string, source string, lang string")
    rollup.apply("two", changes)
    want = collections.Counter()
    for r in docs.collect():
        if r.doc_id not in (3, 5):
            want[(r.source, r.lang)] += len(WORD.findall(r.text or ""))
    want[("s9", "en")] += 3
    held = lambda: {(r.source, r.lang): r.tokens for r in rollup.totals().collect()}
    assert held() == dict(want)
    with pytest.raises(ValueError, match="revised once"):
        rollup.apply("odd", changes.unionByName(changes))
    rollup.compact()
    assert held() == dict(want)
    rollup.apply("three", changes.filter("change = 'delete'"))
    assert held() == dict(want)


def test_rollup_query_revises_deletes_and_compacts(spark, sf, monkeypatch):
    kinds, folded, apply, compact = set(), [], token_rollup.TokenRollup.apply, token_rollup.TokenRollup.compact

    def spy(self, batch_id, changes):
        kinds.update(r.change for r in changes.select("change").distinct().collect())
        return apply(self, batch_id, changes)

    monkeypatch.setattr(token_rollup.TokenRollup, "apply", spy)
    monkeypatch.setattr(token_rollup.TokenRollup, "compact", lambda self: folded.append(compact(self)))
    got = {(r.source, r.lang): (r.n_docs, r.n_tokens, r.n_bytes) for r in QUERIES["op1_token_rollup"](spark, sf).filter("tokenizer = 'words-1'").collect()}
    assert kinds == {"insert", "revise", "delete"} and len(folded) == 1
    want = collections.defaultdict(lambda: (0, 0, 0))
    for r in spark.read.parquet(f"{sf}/documents.parquet").collect():
        more = (1, len(WORD.findall(r.text or "")), len((r.text or "").encode()))
        want[(r.source, r.lang)] = tuple(map(sum, zip(want[(r.source, r.lang)], more, strict=True)))
    assert got == dict(want)


def test_bpe_counter_matches_library():
    import pyarrow as pa

    texts = ["Hello there, it's 12 o'clock", "", None, "é à ü  \n x"]
    encoding = token_rollup._encoding(open(token_rollup.VOCABULARY, "rb").read())
    assert token_rollup.bpe_counter()(pa.array(texts)).tolist() == [len(encoding.encode_ordinary(t or "")) for t in texts]


def test_warc(spark, sf):
    assert rows_of_spark(QUERIES["op9_warc_salvage"](spark, sf)) == rows_of_sql(sf, ORACLES["op9_warc_salvage"])
    lost = spark.createDataFrame([("a", 3, 9)], "path string, records long, bytes long")
    with pytest.raises(RuntimeError, match="lost records"):
        warc.check_complete(lost, spark.createDataFrame([], warc.RECORDS))
    pages = runtime.table(spark, sf, "pages").select("page_id", "url", "html")
    for compress in (True, False):
        manifest = warc.write_archives(warc.with_roles(pages), runtime.scratch_path(spark, "warc"), roll_bytes=1 << 20, compress=compress, tear=7)
        records = runtime.cut(warc.read_archives(manifest, keep_payload=False).drop("payload"), "warc-records")
        warc.check_complete(manifest, records)
        assert records.filter("reason is null").count() == pages.count()
        assert warc.gaps(records).count() == manifest.agg(F.sum("torn")).first()[0] >= pages.count() // 7
    assert warc.page_of(warc.record_id(-5)) == -5 and warc.page_of(warc.record_id(None)) is None


@pytest.mark.parametrize("pack", [warc.gzip_member, lambda x: x])
def test_salvage(pack):
    rng = random.Random(2)
    records = [warc.make_record(i, f"http://x/{i}", rng.randbytes(400 + i)) for i in range(6)]
    parts = [pack(r) for r in records]
    at = np.cumsum([0, *map(len, parts)])
    blob = bytearray(b"".join(parts))
    blob[at[2] - 200] ^= 0xFF
    blob = bytes(blob[: at[4]]) + b"junk bytes" + bytes(blob[at[4] :])[:-30]
    found = list(warc.SalvageReader(io.BytesIO(blob), len(blob)))
    good = [warc.page_of(f.headers["warc-record-id"]) for f in found if not f.reason]
    assert good == [0, 2, 3, 4]
    spans = [(f.offset, f.end) for f in found]
    assert spans[0][0] == 0 and spans[-1][1] == len(blob) and all(a[1] == b[0] for a, b in zip(spans, spans[1:], strict=False))


@pytest.mark.parametrize("pack", [warc.gzip_member, lambda x: x])
def test_long_urls_are_kept(pack):
    urls = ["http://x/" + "a" * n for n in (5, warc.URL_LIMIT - 9, warc.HEADER_LIMIT - 9, warc.HEADER_LIMIT * 2)] + ["http://x/" + "é" * warc.URL_LIMIT]
    blob = b"".join(pack(warc.make_record(i, url, b"page")) for i, url in enumerate(urls))
    found = list(warc.SalvageReader(io.BytesIO(blob), len(blob)))
    assert [warc.page_of(f.headers["warc-record-id"]) for f in found if not f.reason] == list(range(len(urls))) and not any(f.reason for f in found)
    assert found[1].headers["warc-target-uri"] == urls[1] and found[3].headers["warc-target-uri"] == "urn:page:3"


def test_maxent_base_and_model(spark):
    docs = odd_docs(spark).select("doc_id", "text")
    held = F.col("doc_id") % 4 == 1
    got = maxent.score_documents(docs, F.coalesce(held, F.lit(False))).collect()
    counts, total = collections.Counter(), 0
    tokens = lambda t: [w.lower() for w in WORD.findall(t or "")] + [None]
    for r in docs.collect():
        if r.doc_id is None or r.doc_id % 4 != 1:
            counts.update(tokens(r.text))
            total += len(tokens(r.text))
    want = collections.Counter()
    for r in docs.collect():
        t = tokens(r.text)
        want[(r.doc_id, len(t), sum(w in counts for w in t), round(sum(math.log10((counts[w] + 1) / (total + len(counts) + 1)) for w in t), 6))] += 1
    assert collections.Counter((r.doc_id, r.n_tokens, r.n_known, round(r.base_score, 6)) for r in got) == want
    assert all(r.train_tokens == total and r.score < 0 for r in got)
    assert maxent.score_documents(empty(spark).select("doc_id", "text"), F.lit(False)).count() == 0


def test_maxent_is_a_distribution(spark):
    """After a history, the probabilities of all known words, of the end, and of what is new in each subclass sum to one."""
    import pyarrow as pa

    texts = ["the cat sat on the mat", "a dog sat", "the old dog ran on and on"]
    words = sorted({w for t in texts for w in t.split()})
    probe = ["the cat " + w for w in words] + ["the cat", "the cat ran"]
    docs = spark.createDataFrame(list(enumerate(texts)) + [(100 + i, t) for i, t in enumerate(probe)], "doc_id long, text string")
    got = {r.doc_id: r.score for r in maxent.score_documents(docs, F.col("doc_id") >= 100).collect()}
    assert len(got) == len(texts) + len(probe) and all(v < 0 for v in got.values())
    chunk = next(iter(maxent.K.chunks(pa.array(words))))
    marks, forms, _ = maxent.tokens_of(chunk)
    leaf = maxent.class_of(forms) * maxent.SUBCLASSES + maxent.subclass_of(marks)
    assert (maxent.class_of(forms)[forms == 0] == 0).all() and leaf.max() < maxent.CLASSES * maxent.SUBCLASSES
    rng = np.random.default_rng(0)
    weights = rng.standard_normal((sum(maxent.ROOM) + sum(maxent.INNER), maxent.SUBCLASSES)).astype(np.float32)
    codes, starts, total = np.arange(len(marks)), np.array([0]), 0.0
    n, v = collections.Counter(leaf[forms > 0].tolist()), collections.Counter(leaf[forms > 0].tolist())
    outer, _ = maxent.features(codes, starts, marks, maxent.class_of(forms))
    p = maxent.softmax(maxent.class_logits(weights, np.zeros(maxent.CLASSES, np.float32), outer[:, 3:4]))[0]
    for k in range(maxent.CLASSES):
        forced = maxent.class_of(forms).copy()
        forced[3] = k
        _, inner = maxent.features(codes, starts, marks, forced)
        q = maxent.softmax(maxent.class_logits(weights, np.float32(0), inner[:, 3:4]))[0]
        for j in range(maxent.SUBCLASSES):
            x = k * maxent.SUBCLASSES + j
            within = (2 * v[x] + 1) / (n[x] + v[x] + 1)  # every known word once, and what is new
            total += p[k] * (q[j] * within if k else 1 / maxent.SUBCLASSES)
    assert abs(total - 1) < 1e-4


def test_network_gradients():
    rng = np.random.default_rng(1)
    net = langid.Network.fresh(["a", "b", "c"])
    for i, p in enumerate(net.parameters()):
        p[...] = rng.standard_normal(p.shape) * 0.3
    net.inputs, net.states, net.out, net.bias = [w.astype(np.float64) for w in net.inputs], [w.astype(np.float64) for w in net.states], net.out.astype(np.float64), net.bias.astype(np.float64)
    text, want = rng.integers(97, 102, (5, 4)).astype(np.uint8), np.array([0, 1, 2, 1])
    counted = np.ones((5, 4), np.float32)
    _, slopes = langid.gradients(net, text, want, counted)
    for p, g in zip(net.parameters(), slopes, strict=True):
        at = np.unravel_index(np.abs(g).argmax(), g.shape)
        old, eps = p[at], 1e-4
        p[at] = old + eps
        up = langid.gradients(net, text, want, counted)[0]
        p[at] = old - eps
        down = langid.gradients(net, text, want, counted)[0]
        p[at] = old
        assert abs((up - down) / (2 * eps) - g[at]) < 2e-3 + 0.05 * abs(g[at])


def test_language_identification(spark, sf):
    docs = {r.doc_id: r.lang for r in spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "lang").collect()}
    got = QUERIES["op7_bigru"](spark, sf).collect()
    assert np.mean([docs[r.doc_id] == r.lang_pred for r in got if r.held_out]) > 0.9
    assert all(0 <= r.score <= 1 for r in got)
    net = langid.Network.fresh(["de", "en"])
    odd = {r.doc_id: r for r in langid.identify(odd_docs(spark, [(200, "12 34 !", "en", "s", 3, "x", 1, "y", "z", "h", "w", 2, 3)]), net).collect()}
    assert odd[100].lang_pred == odd[101].lang_pred == odd[200].lang_pred == "und" and odd[200].lang_score == 0
    assert langid.fit(empty(spark), F.lit(True)) is None and langid.identify(empty(spark), None).count() == 0
    long = ("the quick brown fox " * 40).encode()
    assert np.allclose(net.label_positions(long).sum(axis=1), 1, atol=1e-4)


def test_appended_columns_win(spark):
    import pyarrow as pa

    out = frames.append_columns(odd_docs(spark), lambda b: [pa.array([1] * b.num_rows, pa.int64())], "N_WORDS long")
    assert "n_words" not in out.columns and out.count() == odd_docs(spark).count()


def test_digests(spark, sf):
    rows = {r.doc_id: r for r in QUERIES["op6_suffix_lpf"](spark, sf).collect()}
    for d in spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").collect():
        if not rows[d.doc_id].n_removed:
            assert rows[d.doc_id].kept_sha256 == hashlib.sha256(d.text.encode()).hexdigest() and rows[d.doc_id].n_spans == 0


@pytest.mark.parametrize("name", ["op2_substring_dedup", "op6_suffix_lpf", "op8_minhash"])
def test_against_sql(spark, sf, name):
    assert rows_of_spark(QUERIES[name](spark, sf)) == rows_of_sql(sf, ORACLES[name])
