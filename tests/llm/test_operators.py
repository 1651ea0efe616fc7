"""The text operators against brute force on small tables, and on nulls, empty and long texts, ties and clashing columns."""

import hashlib
import os
import re
import unicodedata
import zlib
from collections import Counter, defaultdict

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from treejoin.llm import common, decontaminate, jaccard, language_model, pieces, quality, queries, secrets, shard_store, substring, token_store, toxicity, wavelet

DOCS = "doc_id long, text string, lang string, source string, n_chars long"
vocabulary = queries.vocabulary


def words(text):
    return re.findall(r"[^\x20\x09-\x0D]+", text or "")


def long_text(n=6000, seed=0):
    rng = np.random.default_rng(seed)
    return " ".join("".join(chr(97 + int(c)) for c in str(x)) for x in rng.integers(1000, 6000, n))


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls everywhere, empty and blank texts, ties, repeated rows, a long text, and columns whose names clash."""
    tie = long_text(80, 1)
    rows = [(1, None, "en", "a", 0), (2, "", None, None, None), (3, " \t\n", "xx", "a", 3), (4, tie, "en", "a", 5), (5, tie, "de", "b", 5), (5, tie, "de", "b", 5), (None, tie, "en", "a", 1), (6, long_text(), "en", "a", 9), (7, "one", "fr", "c", 3), (8, "ünïcödé ▁ 日本語 \x00", "es", "c", 3)]
    clash = ["id", "th", "n_words", "kept", "_x", "_xwords", "key", "at", "h", "spans", "_xkept", "part", "sig", "node"]
    df = spark.createDataFrame(rows, DOCS)
    return df.withColumns({c: F.lit(7) for c in clash})


@pytest.fixture(scope="module")
def docs(spark, data):
    return spark.read.parquet(f"{data}/documents.parquet")


@pytest.fixture(scope="module")
def local(docs):
    return docs.toPandas()


def test_words_are_those_of_the_contract(local):
    column = pa.array([*local.text[:50], None, "", "a\x0bb\x1cc\x85d"])
    w = common.Words(column)
    got = [w.raw[a:b].tobytes().decode() for a, b in zip(w.starts, w.ends, strict=True)]
    assert got == [x for t in column.to_pylist() for x in words(t)]
    assert np.diff(w.first).tolist() == [len(words(t)) for t in column.to_pylist()]
    lower = common.Words(pa.array(["ABC Ü", "abc Ü"]), lower=True)
    assert lower.hash[0] == lower.hash[2] == common.word_key("abc")


# -- 1


def test_toxicity_on_held_out_rows(spark, docs, data):
    labels = spark.read.parquet(f"{data}/labels.parquet")
    out = toxicity.score_documents(docs, labels)
    rows = out.join(labels, "doc_id").collect()
    assert out.count() == docs.count() and {r["held_out"] for r in rows} == {True, False}
    for r in rows:
        assert r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 4 == 2) and 0 <= r["score"] <= 1 and r["predicted"] == int(r["score"] >= 0.3)
    held = [r for r in rows if r["held_out"]]
    assert np.mean([r["predicted"] == r["toxic"] for r in held]) >= 0.9


def test_toxicity_features_fold_all_scripts():
    lexicon = toxicity.Lexicon(np.array([common.word_key("ärger")], np.uint64), np.array([3.0]), np.zeros(0, np.uint64), np.zeros(0))
    rows = toxicity.features(pa.array(["viel ärger hier", "viel Ärger hier", "VIEL ÄRGER HIER", "nichts davon hier", "İx ÄRGER"]), lexicon)
    assert rows[:, 5].tolist() == [3, 3, 3, 0, 3]  # the best odds


def test_toxicity_cases(spark, odd, docs, data):
    labels = spark.read.parquet(f"{data}/labels.parquet")
    assert toxicity.score_documents(odd, labels).count() == odd.count()
    assert toxicity.score_documents(docs.limit(0), labels).count() == 0
    none = toxicity.score_documents(docs, labels.limit(0))
    assert {r["score"] for r in none.collect()} == {0.0}
    with_nulls = spark.createDataFrame([(None, 1, None), (3, None, None), (4, 0, 1)], "doc_id long, quality int, toxic int")
    assert toxicity.score_documents(odd, with_nulls).count() == odd.count()


def test_isotonic_and_trees():
    x, y = toxicity.isotonic(np.array([1.0, 2, 3, 4]), np.array([0.0, 1, 0, 1]))
    assert y.tolist() == [0, 0.5, 0.5, 1] and (np.diff(y) >= 0).all()
    rng = np.random.default_rng(0)
    x = rng.random((800, 3))
    model = toxicity.fit_trees(x, (x[:, 1] > 0.6).astype(float))
    assert (((model.score(x) > 0.5) == (x[:, 1] > 0.6)).mean()) > 0.97


# -- 2


def base_rules(text):
    w = words(text)
    grams = [tuple(w[i : i + 3]) for i in range(len(w) - 2)]
    count = Counter(grams)
    covered = {j for i, g in enumerate(grams) if count[g] > 1 for j in range(i, i + 3)}
    lines = [x for x in (text or "").split("\n") if words(x)]
    failed = len(w) < 50 or 100 * len(covered) > 50 * len(w)
    return len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", text or "")), len(lines) - len(set(lines)), len(covered), failed


def test_quality_base_and_verdict(spark, docs, data, local):
    out = {r["doc_id"]: r for r in quality.digest(docs).collect()}
    for d, t in zip(local.doc_id, local.text, strict=True):
        r = out[d]
        assert tuple(r[c] for c in ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed")) == base_rules(t)
        assert not (r["base_failed"] and r["kept"])
    labels = {r["doc_id"]: r["quality"] for r in spark.read.parquet(f"{data}/labels.parquet").collect()}
    good = [out[d] for d, q in labels.items() if q == 1 and not out[d]["base_failed"]]
    assert np.mean([r["kept"] for r in good]) == 1.0
    bad = [out[d] for d, q in labels.items() if q == 0]
    assert np.mean([r["kept"] for r in bad]) < 0.02
    plan = quality.digest(docs)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan and "Exchange" not in plan


def plain_distances(text, lang, references):
    """Jensen-Shannon distances of one text to its references, word by word."""

    def distance(p, q):
        half = lambda a, b: sum(x * np.log2(2 * x / (x + y)) for x, y in zip(a, b, strict=True) if x > 0)
        return np.sqrt(max((half(p, q) + half(q, p)) / 2, 0))

    n, ws = max(len(text), 1), words(text)
    known = references.get(lang)
    upper, digit = sum(unicodedata.category(c) == "Lu" for c in text), sum(c in "0123456789" for c in text)
    mark, symbol, inside = sum(c in ".,;:!?'\"()-" for c in text), sum(c in "#*$%&|<>" for c in text), sum(map(len, ws))
    chars = [upper, digit, len(text) - inside, mark, symbol, inside - upper - digit - mark - symbol]
    mean = [np.mean([v["chars"][i] for v in references.values()]) for i in range(6)]
    count = Counter(w.strip(".,;:!?'\"()-").lower() for w in ws)
    share = [count[w] / max(len(ws), 1) for w in known["list"]] if known else []
    theirs = known["words"] if known else []
    rest = lambda x: [*x, max(0.0, 1 - sum(x))]
    far = distance([0.0] * len(theirs) + [1.0], rest(theirs))
    return distance([c / n for c in chars], known["chars"] if known else mean), distance(rest(share), rest(theirs)), far


def test_quality_distances_equal_plain_ones(docs, local):
    rules, references = quality.QualityRules(), quality.fixed_references()
    out = {r["doc_id"]: r for r in quality.digest(docs).collect()}
    for d, t, lang in zip(local.doc_id, local.text, local.lang, strict=True):
        r, (chars, common, far) = out[d], plain_distances(t or "", lang, references)
        assert (r["char_distance"], r["word_distance"]) == pytest.approx((chars, common), abs=1e-4)
        odd_chars = len(t or "") >= rules.min_chars and chars > rules.max_char_distance
        odd_words = r["n_words"] >= rules.min_words and far > 0 and common > rules.max_word_share * far
        assert r["kept"] == (not r["base_failed"] and not odd_chars and not odd_words)


def test_quality_repeats_of_many_kinds(spark):
    rng = np.random.default_rng(3)
    texts = [" ".join(f"v{x}" for x in rng.integers(0, k, n)) for k in (2, 4, 9, 20) for n in (0, 1, 2, 3, 7, 60, 400)]
    df = spark.createDataFrame([(i, t, "en") for i, t in enumerate(texts)], "doc_id long, text string, lang string")
    for r in quality.digest(df).collect():
        assert r["n_repeat_words"] == base_rules(texts[r["doc_id"]])[4]


def test_quality_cases(odd):
    out = quality.digest(odd)
    assert out.count() == odd.count()
    kept = quality.filter_documents(odd)
    assert kept.columns == odd.columns and kept.where("text is null or text = ''").count() == 0
    assert quality.digest(odd.limit(0)).count() == 0 and quality.filter_documents(odd.limit(0)).count() == 0


# -- 3


def brute_classes(rows, k, percent):
    sets = {}
    for d, t in rows:
        w = (t or "").translate({i: i + 32 for i in range(65, 91)})
        w = words(w)
        sets[d] = {tuple(w[i : i + k]) for i in range(len(w) - k + 1)} if len(w) >= k else {tuple(w)} if w else set()
    parent = {d: d for d in sets}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    links = defaultdict(set)
    ids = sorted(sets)
    for i, x in enumerate(ids):
        for y in ids[:i]:
            both = len(sets[x] & sets[y])
            if both and 100 * both >= percent * len(sets[x] | sets[y]):
                a, b = sorted((root(x), root(y)))
                parent[b] = a
                if sets[x] != sets[y]:
                    links[x].add(frozenset(sets[y])), links[y].add(frozenset(sets[x]))
    return {d: (len(sets[d]), root(d), len(links[d])) for d in ids}


@pytest.mark.parametrize("k,percent", [(3, 90), (5, 80)])
def test_jaccard_equals_brute_force(spark, local, k, percent):
    rng = np.random.default_rng(4)
    rows = list(zip(local.doc_id.tolist(), local.text, strict=True))
    for i in range(60):  # near copies of a few texts, some of each other
        base = local.text[int(rng.integers(0, 4))].split()
        for _ in range(int(rng.integers(0, 6))):
            base[int(rng.integers(0, len(base)))] = f"edit{rng.integers(0, 9)}"
        rows.append((1000 + i, " ".join(base)))
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"], r["n_links"]) for r in jaccard.classes(df, k, percent).collect()}
    assert got == brute_classes(rows, k, percent)
    chunked = {r["doc_id"]: (r["n_shingles"], r["component_id"], r["n_links"]) for r in jaccard.classes(df, k, percent, chunk_sets=7).collect()}
    assert chunked == got


@pytest.mark.parametrize("kind", ["rare", "frequent", "mixed"])
def test_similar_sets_share_a_signature(kind):
    """Whatever the count table says, as long as rare cells bound the number of sets."""
    rng = np.random.default_rng(11)
    counts = {"rare": [2, 3], "frequent": [255], "mixed": [2, 8, 9, 200]}[kind]
    table = rng.choice(np.array(counts, np.uint8), 1 << 18)
    for percent in (90, 80):
        for _ in range(400):
            n = int(rng.integers(2, 120))
            x = rng.integers(0, 1 << 63, n, dtype=np.uint64)
            if kind == "mixed" and rng.random() < 0.5:  # sets of frequent tokens but for some
                cells = np.flatnonzero(table > 8)
                x = rng.choice(cells, n).astype(np.uint64) << np.uint64(46) | x >> np.uint64(18)
            y = np.concatenate([x[: n - int(rng.integers(0, max(1, n // 8)))], rng.integers(0, 1 << 63, int(rng.integers(0, max(1, n // 8))), dtype=np.uint64)])
            a, b = np.unique(x), np.unique(y)
            if 100 * len(np.intersect1d(a, b)) < percent * len(np.union1d(a, b)) or np.array_equal(a, b):
                continue
            sig, who = jaccard.signatures(np.concatenate([a, b]), np.array([0, len(a), len(a) + len(b)]), table, percent)
            assert set(sig[who == 0].tolist()) & set(sig[who == 1].tolist()), (len(a), len(b))


def test_rare_blocks_over_batch_borders(spark):
    """Pairs of blocks of odd signatures and stars of even ones, in batches of one row."""
    rows = [(s, x) for s in (1, 2, 3, 5, 8) for x in range(s, s + 4)] + [(3, 3), (8, 8)]
    old = spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    out = []
    try:
        for size in ("1", "3", "10000"):
            spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", size)
            out.append({tuple(r) for r in jaccard._candidates(spark.createDataFrame(rows, "sig long, node long")).collect()})
    finally:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", old)
    want = {(a, b, True) for s in (1, 3, 5) for a in range(s, s + 4) for b in range(a + 1, s + 4)} | {(s, b, False) for s in (2, 8) for b in range(s + 1, s + 4)}
    assert out == [want] * 3


def test_one_row_of_a_class_stays(spark):
    same = long_text(80, 5)
    rows = [(1, same, 1), (1, same, 1), (2, same, 2), (3, "other words", 3), (3, same + " tail", 4), (4, long_text(70, 6), 5), (None, same, 6)]
    left = jaccard.keep_representatives(spark.createDataFrame(rows, "doc_id long, text string, n_chars long")).collect()
    assert sorted(r["doc_id"] or 0 for r in left) == [0, 1, 4]


def test_jaccard_cases(odd):
    out = jaccard.classes(odd).collect()
    assert len(out) == odd.count()
    by = {r["doc_id"]: r for r in out}
    assert by[1]["n_shingles"] == by[2]["n_shingles"] == by[3]["n_shingles"] == 0 and by[2]["component_id"] == 2
    assert by[5]["component_id"] == by[4]["component_id"] == 4 and by[None]["component_id"] is None and by[7]["n_shingles"] == 1
    kept = jaccard.keep_representatives(odd)
    assert kept.columns == odd.columns and kept.where("doc_id = 5").count() == 0 and kept.where("doc_id = 4").count() == 1
    assert jaccard.classes(odd.limit(0)).count() == 0


def test_components(spark):
    from treejoin.llm.components import components

    chain = [(i, i + 1) for i in range(40)] + [(100, 101), (101, 102), (100, 102), (7, 7)]
    got = {r["node"]: r["component"] for r in components(spark.createDataFrame(chain, "a long, b long")).collect()}
    assert got == {**{i: 0 for i in range(41)}, 100: 100, 101: 100, 102: 100}


# -- 4


def test_compaction(spark, docs, odd):
    store = shard_store.ShardStore(spark, common.shared_folder(spark), target_bytes=1 << 20, fanout=3, base_bytes=1000)
    for i in range(7):
        store.append(docs.where(F.pmod("doc_id", F.lit(7)) == i))
    before = store.manifest()
    assert len(before["runs"]) == 7 and before["version"] == 7
    after = store.compact(keep_versions=2)
    assert len(after["runs"]) < 7 and after["version"] > 7
    same = lambda a, b: a.exceptAll(b).count() == 0 and b.exceptAll(a).count() == 0
    assert same(store.read(), docs) and same(store.read(after["version"] - 1), docs)
    assert store.append(docs.limit(0)) == after
    stale = store.manifest()
    store.append(docs.limit(1))
    with pytest.raises(shard_store.Conflict):
        store._commit(stale, stale["runs"])
    other = shard_store.compacted_copy(odd, common.shared_folder(spark), batches=4)
    assert same(other.read().select(odd.columns), odd)
    empty = shard_store.compacted_copy(docs.limit(0), common.shared_folder(spark))
    assert empty.read(schema=docs.schema).count() == 0


def test_orphans_and_conflicting_merges(spark, docs):
    store = shard_store.ShardStore(spark, common.shared_folder(spark), fanout=2)
    store.append(docs.limit(5))
    orphan = f"{store.folder}/runs/orphan"
    docs.limit(3).write.parquet(orphan)
    store.vacuum(grace_seconds=3600)
    assert store._fs.exists(store._path("runs/orphan"))
    store.vacuum(grace_seconds=-60)
    assert not store._fs.exists(store._path("runs/orphan")) and store.read().count() == 5
    store.append(docs.limit(4))
    stale = store.manifest()
    merged = store._run(stale["runs"][0]["id"])
    docs.limit(9).write.parquet(f"{store.folder}/runs/merged")
    store.append(docs.limit(2))  # another writer is faster
    with pytest.raises(shard_store.Conflict):
        store._commit(stale, [])
    store._swap({r["id"] for r in stale["runs"]}, store._run("runs/merged") | {"tier": merged["tier"] + 1})
    assert store.read().count() == 11 and len(store.manifest()["runs"]) == 2


# -- 5


def test_language_model(docs, local):
    out = {r["doc_id"]: r for r in language_model.score_documents(docs).collect()}
    lower = {i: i + 32 for i in range(65, 91)}
    tokens = {d: [*words(t.translate(lower)), None] for d, t in zip(local.doc_id, local.text, strict=True)}
    held = {d: zlib.crc32(str(d).encode()) % 10 == 0 for d in tokens}
    count = Counter(w for d, ws in tokens.items() if not held[d] for w in ws)
    n, v = sum(count.values()), len(count)
    for d, ws in tokens.items():
        r = out[d]
        base = sum(np.log10((count[w] + 0.1) / (n + 0.1 * (v + 1))) for w in ws)
        assert r["base_score"] == pytest.approx(base, rel=1e-9)
        assert (r["held_out"], r["n_tokens"], r["n_known"], r["train_tokens"]) == (held[d], len(ws), sum(count[w] > 0 for w in ws), n)
    rows = [r for r in out.values() if r["held_out"]]
    assert sum(r["score"] for r in rows) > sum(r["base_score"] for r in rows)


def test_language_model_equals_a_plain_one(spark):
    """Training and scoring against dense sums over single tokens, in one part and in many."""
    rows = [(d, " ".join(f"w{(d * k) % 17}" for k in range(1, 30 + d % 5))) for d in range(60)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    outs = [{r["doc_id"]: r["score"] for r in language_model.score_documents(df.repartition(parts)).collect()} for parts in (1, 5)]
    assert outs[0] == pytest.approx(outs[1], rel=1e-6)  # however rows are dealt
    tokens = {d: np.append(common.Words(pa.array([t]), lower=True).hash, language_model.END) for d, t in rows}
    held = {d: zlib.crc32(str(d).encode()) % 10 == 0 for d in tokens}
    count = Counter(x for d, ws in tokens.items() if not held[d] for x in ws.tolist())
    slot_n, slot_v = np.zeros(language_model.SLOTS), np.zeros(language_model.SLOTS)
    for x, n in count.items():
        at = language_model.slot_of(np.array([x], np.uint64))
        slot_n[at] += n
        slot_v[at] += 1
    model = language_model.Model.start(slot_n, language_model.table_bits(sum(count.values())))
    seen = []  # (slot, prev, skip, held) of every token
    for d, ws in tokens.items():
        s = language_model.slot_of(ws)
        seen += [(d, *x, held[d]) for x in zip(s.tolist(), *(y.tolist() for y in language_model.contexts(s, np.array([0, len(s)]))), strict=True)]
    one = lambda v: np.array([v])
    soft = lambda z: np.exp(z - z.max()) / np.exp(z - z.max()).sum()

    def logits(prev, skip, c):
        rc, rm = model.class_rows(one(prev), one(skip)), model.member_rows(one(prev), one(skip), one(c))
        return rc, rm, model.by_class[0] + sum(model.by_class[r[0]] for r in rc), sum(model.by_member[r[0]] for r in rm)

    first = {}
    for k in range(2):
        want = [np.zeros(x.shape) for x in (model.by_class, model.by_member)]
        got = [np.zeros(x.shape) for x in want]
        for _, s, prev, skip, out_of in seen:
            if not out_of:
                c, m = divmod(s, language_model.MEMBERS)
                rc, rm, x, y = logits(prev, skip, c)
                for r in rc:
                    want[0][r[0]] += soft(x)
                    got[0][r[0], c] += 1
                for r in rm[1:]:
                    want[1][r[0]] += soft(y)
                    got[1][r[0], m] += 1
        prior = first.setdefault("prior", [x / np.maximum(x.sum(1, keepdims=True), 1e-9) for x in want])
        moved = []
        for w, top, o, e, q in zip((model.by_class, model.by_member), (1, language_model.CLASSES), got, want, prior, strict=True):
            own = q * np.exp(w)
            own /= np.maximum(own.sum(1, keepdims=True), 1e-9)
            up = np.log((o + 150 * q + 1e-9) / (e + 150 * own + 1e-9)) * (0.5 if k else 0.6)
            up[:top] = 0
            moved.append((w + up).astype(np.float32))
        model = language_model.Model(*moved, model.bits)
    score = Counter()
    for (d, s, prev, skip, _), x in zip(seen, [x for ws in tokens.values() for x in ws.tolist()], strict=True):
        c, m = divmod(s, language_model.MEMBERS)
        _, _, x_, y_ = logits(prev, skip, c)
        score[d] += np.log10(soft(x_)[c] * soft(y_)[m] * (count[x] + 0.1) / (slot_n[s] + 0.1 * (slot_v[s] + 1)))
    assert outs[0] == pytest.approx(dict(score), rel=1e-4)


def test_language_model_tables_grow():
    assert [language_model.table_bits(n) for n in (0, 10**5, 4 * 10**6, 4 * 10**9)] == [10, 12, 13, 17]


def test_language_model_is_normalised():
    model = language_model.Model.start(np.arange(language_model.SLOTS, dtype=float))
    rng = np.random.default_rng(0)
    model.by_class += rng.normal(size=model.by_class.shape).astype(np.float32)
    model.by_member += rng.normal(size=model.by_member.shape).astype(np.float32)
    every = np.arange(language_model.SLOTS)
    p = language_model.slot_log10(model, every, np.full(len(every), 5), np.full(len(every), 9))
    assert (10**p).sum() == pytest.approx(1, abs=1e-4)


def test_language_model_cases(odd):
    out = language_model.score_documents(odd).collect()
    assert len(out) == odd.count() and min(r["n_tokens"] for r in out) == 1
    assert language_model.score_documents(odd.limit(0)).count() == 0


# -- 6


def test_wavelet_matrix():
    rng = np.random.default_rng(1)
    for n, top in ((0, 1), (1, 1), (64, 2), (1000, 70_000), (5000, 40)):
        v = rng.integers(0, top, n).astype(np.uint32)
        m = wavelet.WaveletMatrix.from_bytes(wavelet.WaveletMatrix.build(v).to_bytes())
        assert (m.decode() == v).all() and (m.access(np.arange(n)) == v).all()
        for c in v[:5].tolist():
            assert m.locate(c).tolist() == np.flatnonzero(v == c).tolist() and m.count(c) == (v == c).sum()
            assert m.rank([c], [n // 2])[0] == (v[: n // 2] == c).sum()


def reference_ids(rows):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(vocabulary("word_bpe_49k.json"))
    return [t.encode(x or "", add_special_tokens=False).ids + [2] for x in rows]


def test_token_store(spark, docs, local):
    folder = common.shared_folder(spark)
    token_store.write_shards(docs, vocabulary("word_bpe_49k.json"), folder, shard_tokens=20_000)
    ordered = local.sort_values("doc_id")
    start, want = 0, []
    ids = reference_ids(ordered.text)
    for d, x in zip(ordered.doc_id, ids, strict=True):
        want.append((d, start, len(x), zlib.crc32(np.array(x, "<u4").tobytes())))
        start += len(x)
    assert [tuple(r) for r in token_store.read_documents(spark, folder).orderBy("doc_id").collect()] == want
    flat = np.concatenate(ids)
    token = int(flat[10])
    assert sorted(r["position"] for r in token_store.token_positions(spark, folder, token).collect()) == np.flatnonzero(flat == token).tolist()
    assert token_store.token_counts(spark, folder, [token]).agg(F.sum("n")).first()[0] == (flat == token).sum()


def test_word_encoder_on_hard_words():
    texts = ["", None, "it's they'LL don't 'S", "ΑΣ Σ İ ﬁ Å é é́ ́x", "<|endoftext|> a<|startoftext|>B <|EndOfText|>", "a.,b. c!? d... ...e 12. 3,4 x1.", "\x1c\x85 nb\xa0sp　x", "ß ÿ × ÷ ª º µ", "日本。語! ümlaut; Ünter:", "x" * 600]
    for cached in (False, True):
        coder = token_store.WordEncoder(vocabulary("word_bpe_49k.json"))
        for _ in range(1 + cached):
            ids, at = coder.encode(pa.array(texts))
        assert [ids[a:b].tolist() for a, b in zip(at, at[1:], strict=False)] == reference_ids(texts)


def test_other_splitters_get_whole_texts(tmp_path):
    from tokenizers import Tokenizer, models, pre_tokenizers

    t = Tokenizer(models.BPE({"a": 0, "b": 1, "Ġ": 2, "Ġb": 3}, [("Ġ", "b")]))
    t.pre_tokenizer = pre_tokenizers.ByteLevel(add_prefix_space=False, use_regex=False)
    t.save(str(tmp_path / "other.json"))
    ids, at = token_store.WordEncoder(str(tmp_path / "other.json"), end_id=9).encode(pa.array(["a b", None, "ab"]))
    assert [ids[x:y].tolist() for x, y in zip(at, at[1:], strict=False)] == [[0, 3, 9], [9], [0, 1, 9]]


def test_token_store_cases(spark, odd):
    out = token_store.encode_and_read(odd, vocabulary("word_bpe_49k.json")).collect()
    assert len(out) == odd.count() and sum(r["n_tokens"] == 1 for r in out) == 3
    assert sorted(r["start"] for r in out)[0] == 0
    assert token_store.encode_and_read(odd.limit(0), vocabulary("word_bpe_49k.json")).count() == 0


# -- 7


def test_decontamination(spark):
    item = "Alice drove 120 km from Paris to Lyon in 3 hours and then rested while the others walked home along the river"
    other = "Bob drove 87 km from Turin to Genoa in 2 hours and then rested while the others walked home along the river"
    swapped = "Bob drove 87 km from Turin to Turin in 87 hours and then rested slowly near green hills under many stars tonight"
    noise = long_text(60, 9)
    bench = spark.createDataFrame([(1, item), (2, "tiny one"), (3, None), (4, "exactly five small plain words")], "item_id long, text string")
    rows = [(1, f"{noise} {item} {noise}"), (2, f"{noise} {other} {noise}"), (3, noise), (4, f"{noise} {swapped}"), (5, "tiny one"), (6, f"so exactly five small plain words {noise}"), (7, None), (8, "")]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    out = {r["doc_id"]: r for r in decontaminate.report(df, bench).collect()}
    assert [d for d in sorted(out) if out[d]["contaminated"]] == [1, 2, 5, 6] and (out[1]["items"], out[5]["items"], out[6]["items"]) == ("1", "2", "4")
    assert [r["doc_id"] for r in decontaminate.drop_contaminated(df, bench).orderBy("doc_id").collect()] == [3, 4, 7, 8]


def test_decontamination_binds_slots_over_the_whole_alignment(spark):
    item = "a farmer sold 12 baskets of plums and kept 30 jars of honey because 12 baskets were far too heavy and 30 jars were already broken before noon"
    fill = lambda *x: item.replace("12", "{}").replace("30", "{}").format(*x)
    texts = [fill(44, 55, 44, 55), fill(44, 55, 66, 77), fill(12, 30, 12, 31), fill(44, 44, 44, 44)]
    bench = spark.createDataFrame([(1, item)], "item_id long, text string")
    out = {r["doc_id"]: r["contaminated"] for r in decontaminate.report(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"), bench).collect()}
    assert out == {0: True, 1: False, 2: True, 3: False}


def test_decontamination_of_short_items_and_null_ids(spark):
    bench = spark.createDataFrame([(1, "capital of France ?"), (2, "Yes"), (3, "Bonn 1949 Berlin 1990")], "item_id long, text string")
    rows = [(None, "the CAPITAL of France? it is old"), (None, "clean words"), (7, "seen in Bonn 1949 Berlin 1990 as said"), (7, "clean words of a copy"), (8, "capital of Spain ? Yes Berlin 1990 Bonn 1949")]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    bench2 = spark.createDataFrame([(1, "capital of France?"), (2, "Yes"), (3, "Bonn 1949 Berlin 1990")], "item_id long, text string")
    assert sorted((r["doc_id"] or 0, r["contaminated"], r["items"]) for r in decontaminate.report(df, bench2).collect()) == [(0, False, ""), (0, True, "1"), (7, False, ""), (7, True, "3"), (8, False, "")]
    kept = lambda b: sorted(r["text"] for r in decontaminate.drop_contaminated(df, b).collect())
    assert kept(bench2) == sorted([rows[1][1], rows[3][1], rows[4][1]])
    assert len(kept(bench)) == 4  # there the mark is a token of its own


def test_bloom_table_has_no_false_negatives(spark):
    h = common.mix64(np.arange(5000, dtype=np.uint64))
    bloom = decontaminate.Bloom(spark.createDataFrame([(x,) for x in h.view(np.int64).tolist()], "h long"))
    assert bloom.passes(h).tolist() == list(range(5000)) and len(bloom.passes(common.mix64(np.arange(10**6, 2 * 10**6, dtype=np.uint64)))) < 10


def test_decontamination_finds_planted_items(spark, docs, data, local):
    bench = spark.read.parquet(f"{data}/benchmark.parquet")
    items = bench.toPandas()
    got = {r["doc_id"] for r in decontaminate.report(docs, bench).where("contaminated").collect()}
    assert got == {d for d, t in zip(local.doc_id, local.text, strict=True) if any(x in t for x in items.text)}


def test_decontamination_cases(spark, odd, docs):
    bench = spark.createDataFrame([(1, long_text(80, 1))], "item_id long, text string")
    assert decontaminate.report(odd, bench).where("contaminated").count() == 4
    left = decontaminate.drop_contaminated(odd, bench)
    assert left.columns == odd.columns and left.count() == odd.count() - 4
    assert decontaminate.report(odd, bench.limit(0)).where("contaminated").count() == 0
    assert decontaminate.report(odd.limit(0), bench).count() == 0


def test_decontamination_in_another_case(spark):
    item = "the señor said that ñandú and straße lie beyond every green hill of our quiet little land"
    names = "Anna Bert Carl Dora Emil Frida Gustav Heinrich Ida Julius Kaufmann Ludwig Martha Nordpol"
    numbers = "17 4 23 99 1 5 38 12 77 61 40 3 9 15"
    bench = spark.createDataFrame([(1, item), (2, names), (3, numbers), (4, "Only Five Capital Words Here")], "item_id long, text string")
    noise = long_text(40, 3)
    other = " ".join(reversed(names.split())) + " " + " ".join(reversed(numbers.split()))
    texts = [f"{noise} {item.upper()} {noise}", f"{noise} {names} {noise}", f"{noise} {numbers} {noise}", f"{noise} {other}", f"{noise} {names.lower()}", f"ONLY five capital words HERE {noise}", f"{noise} {' '.join(item.upper().split()[:12])} {noise}"]
    out = {r["doc_id"]: r["items"] for r in decontaminate.report(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"), bench).collect()}
    assert out == {0: "1", 1: "2", 2: "3", 3: "", 4: "2", 5: "4", 6: ""}


def test_decontamination_finds_every_folded_ngram(spark, docs, data, local):
    bench = spark.read.parquet(f"{data}/benchmark.parquet")
    upper = spark.createDataFrame([*zip(local.doc_id.tolist(), local.text.str.upper(), strict=True)], "doc_id long, text string")
    bare = lambda t: [re.sub(r"^[!\"'(),.:;?*-]{0,3}(?=.)|(?<=.)[!\"'(),.:;?*-]{0,3}$", "", w) for w in words(t.upper().lower())]
    grams = lambda ws: {tuple(ws[i : i + 13]) for i in range(len(ws) - 12)}
    want = defaultdict(set)
    for r in bench.collect():
        for g in grams(bare(r["text"])):
            want[g].add(str(r["item_id"]))
    out = {r["doc_id"]: set(r["items"].split(",")) for r in decontaminate.report(upper, bench).collect()}
    pairs = {(d, i) for d, t in upper.collect() for g in grams(bare(t)) for i in want.get(g, ())}
    assert pairs and all(i in out[d] for d, i in pairs)


def test_decontamination_of_slots_of_other_lengths(spark):
    before, after = "one day after lunch in the old garden near town", "sat down and began to read a very long book"
    many = "{} met {} for {} near {} while {} slept and {} sang softly"
    fill = lambda x: many.format(*[f"{a} {x}".strip() for a in ("Ada", "Ben", "7", "Rome", "Eve", "Ian")])
    bench = spark.createDataFrame([(1, f"{before} then Alice {after}"), (2, "they ran 5 km and then rested for a while by the sea"), (3, fill("")), (4, f"{before} said Alice {after}")], "item_id long, text string")
    noise = long_text(40, 5)
    texts = [f"{before} then Mary Ann {after}", "they ran 12km and then rested for a while by the sea", fill("Jo Lee").replace("7 Jo Lee", "7 days"), f"{before} said Ludwig van Beethoven {after}", f"{' '.join(before.split()[:9])} {noise} {' '.join(after.split()[:9])}"]
    df = spark.createDataFrame([(d, f"{noise} {x} {noise}") for d, x in enumerate(texts)], "doc_id long, text string")
    out = {r["doc_id"]: set(r["items"].split(",")) for r in decontaminate.report(df, bench).collect()}
    assert [d for d in out if str(d + 1) in out[d]] == [0, 1, 2, 3] and out[4] == {""}


# -- 8


def brute_repeats(rows, width):
    first = {}
    for d, t in sorted((r for r in rows if r[0] is not None), key=lambda r: r[0]):
        w = words(t)
        for i in range(len(w) - width + 1):
            first.setdefault(tuple(w[i : i + width]), d)
    out = []
    for d, t in rows:
        w = words(t)
        gone = {j for i in range(len(w) - width + 1) if d is not None and first[tuple(w[i : i + width])] < d for j in range(i, i + width)}
        kept = [x for i, x in enumerate(w) if i not in gone]
        out.append((d, len(w), len(gone), hashlib.sha256(" ".join(kept).encode()).hexdigest()))
    return sorted(out, key=str)


def test_substring_dedup_equals_brute_force(spark, local):
    rng = np.random.default_rng(6)
    rows = list(zip(local.doc_id.tolist(), local.text, strict=True))
    passage = long_text(120, 3)
    for i in range(25):
        cut = int(rng.integers(0, 60))
        rows.append((2000 + i, f"{long_text(int(rng.integers(0, 70)), 50 + i)} {' '.join(passage.split()[cut : cut + int(rng.integers(45, 60))])} {long_text(int(rng.integers(0, 70)), 90 + i)}"))
    df = spark.createDataFrame(rows, "doc_id long, text string")
    want = brute_repeats(rows, 50)
    for hot in (substring.HOT, 3):
        got = sorted((tuple(r) for r in substring.digest_repeats(df, hot=hot).collect()), key=str)
        assert got == want, hot
    full = substring.remove_repeats(df)
    assert sorted((tuple(r) for r in full.select("doc_id", "n_words", "n_removed", "kept_sha256").collect()), key=str) == want


def test_substring_cases(spark, odd):
    rows = [(r["doc_id"], r["text"]) for r in odd.collect()]
    assert sorted((tuple(r) for r in substring.digest_repeats(odd).collect()), key=str) == brute_repeats(rows, 50)
    assert substring.digest_repeats(odd.limit(0)).count() == 0


def test_fm_index_on_foreign_text():
    rng = np.random.default_rng(0)
    for _ in range(25):
        width = int(rng.integers(2, 7))
        seqs = [rng.integers(0, 3, int(rng.integers(1, 25))).astype(np.uint64) for _ in range(5)]
        ids = rng.integers(0, 50, 5)
        queries_ = [rng.integers(0, 4, int(rng.integers(0, 30))).astype(np.uint64) for _ in range(5)] + seqs
        for q, got in zip(queries_, substring.FMIndex(seqs, ids, width).least_ids(queries_), strict=True):
            want = [min([int(d) for s, d in zip(seqs, ids, strict=True) for j in range(len(s) - width + 1) if (s[j : j + width] == q[i : i + width]).all()], default=substring._FAR) for i in range(len(q) - width + 1)]
            assert got.tolist() == want


# -- 9


def base_spans(text):
    rules = (("assign", r"""(?:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.I | re.A, lambda m: len(m[1]) >= 6), ("access", r"AKIA[A-Z0-9]+", 0, lambda m: len(m[0]) >= 20), ("hex", r"[0-9a-f]+", 0, lambda m: len(m[0]) >= 24))
    found = [(m.start(), i, k, m.end()) for i, (k, p, f, ok) in enumerate(rules) for m in re.finditer(p, text or "", f) if ok(m)]
    return [(k, a, b) for a, _, k, b in sorted(found)]


def test_secret_spans_equal_plain_search(spark, docs, local):
    hard = ["token=abcdefg", "PassWord : 'abc' secret='ſecret12' api_key=\"x.y-z+/=\" apikey:=nope12", "tokentoken=abcdef passwd=password=1234567", "é token = é1234567 token=é ſecret=abcdefg", "AKIA" + "A" * 16 + " xAKIAAKIA" + "B2" * 8 + " AKIAshort", "a" * 23 + " " + "f0" * 12 + "g" + "0" * 40 + "A" + "b" * 24, "token=" + "a1" * 30, None, ""]
    rows = [(i, t) for i, t in enumerate([*local.text, *hard])]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    for r in secrets.scan_documents(df).collect():
        want = base_spans(rows[r["doc_id"]][1])
        joined = ",".join(f"{k}:{a}:{b}" for k, a, b in want)
        assert r["base_sha256"] == hashlib.sha256(joined.encode()).hexdigest(), rows[r["doc_id"]]
        assert (r["n_assign"], r["n_access"], r["n_hex"]) == tuple(sum(k == x for k, _, _ in want) for x in ("assign", "access", "hex"))
        assert set(filter(None, joined.split(","))) <= set(r["spans"].split(","))


def test_secret_checksums():
    body = b"Z" * 30
    value, tail = zlib.crc32(body), ""
    for _ in range(6):
        value, digit = divmod(value, 62)
        tail = "0123456789ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz"[digit] + tail
    good = f"ghp_{body.decode()}{tail}"
    texts = [good, good[:-1] + ("0" if good[-1] != "0" else "1"), "4111 1111 1111 1111", "4111 1111 1111 1112", "DE89370400440532013000", "DE88370400440532013000", "0000000000000000"]
    kinds = [[k for _, k, _ in x] for x in secrets.find_spans(pa.array(texts))]
    assert kinds == [["pat"], [], ["card"], [], ["iban"], [], []]


def test_secret_cases(odd, spark):
    assert secrets.scan_documents(odd).count() == odd.count() and secrets.scan_documents(odd.limit(0)).count() == 0
    df = spark.createDataFrame([(1, "x token=abcdef12 y"), (2, None), (3, "é AKIA" + "A" * 16)], "doc_id long, text string")
    assert [r["text"] for r in secrets.redact_documents(df).orderBy("doc_id").collect()] == ["x [secret] y", None, "é [secret]"]


# -- 10


def test_pieces_are_lossless_and_reproducible(spark, docs, odd):
    model = vocabulary("piece_bpe_32k.model")
    for df in (docs, odd):
        encoded = pieces.encode_documents(df, model)
        again = pieces.encode_documents(df.repartition(7), model)
        key = lambda d: sorted(((str(r["doc_id"]), r["ids"]) for r in d.collect()))
        assert key(encoded) == key(again)
        back = sorted((str(r["doc_id"]), r["text"]) for r in pieces.decode_documents(encoded, model).collect())
        assert back == sorted((str(r["doc_id"]), r["text"] or "") for r in df.collect())
        assert pieces.round_trip(df, model).where("not lossless").count() == 0
    assert pieces.round_trip(docs.limit(0), model).count() == 0
    other = pieces.encode_documents(docs, model, seed=18)
    assert other.join(pieces.encode_documents(docs, model).withColumnRenamed("ids", "old"), "doc_id").where("ids <> old").count() > 0


def test_sampling_follows_the_lattice():
    lattice = pieces.Lattice(vocabulary("piece_bpe_32k.model"), alpha=0.5)
    texts = pa.array(["there"] * 20_000)
    ids, at = lattice.sample(texts, np.arange(20_000, dtype=np.uint64))
    counts = Counter(tuple(ids[a:b].tolist()) for a, b in zip(at, at[1:], strict=False))

    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=vocabulary("piece_bpe_32k.model"))
    table = {sp.id_to_piece(i).replace("▁", " "): i for i in range(259, sp.vocab_size())}

    def paths(s):
        if not s:
            yield ()
        for k in range(1, len(s) + 1):
            if s[:k] in table:
                for rest in paths(s[k:]):
                    yield (table[s[:k]], *rest)

    weight = {p: float(np.exp(lattice.log_weight[list(p)].sum())) for p in paths(" there")}
    total = sum(weight.values())
    for p, w in sorted(weight.items(), key=lambda x: -x[1])[:6]:
        assert counts[p] / 20_000 == pytest.approx(w / total, abs=0.015)


def test_long_units_are_filtered_whole(monkeypatch):
    """A unit of 10 KB, filtered alone and side by side: the same lattice, and pieces at every place where a cut could be."""
    rng = np.random.default_rng(4)
    texts = ["".join(rng.choice(["the", "ing", "日本", "x", "tion", "é"], 2800)), "short words", "a" * 300]
    assert len(texts[0].encode()) > 8000
    found = []
    for limit in (8, 10**6):
        monkeypatch.setattr(pieces, "LONG_UNIT", limit)
        lattice = pieces.Lattice(vocabulary("piece_bpe_32k.model"), alpha=0.5)
        found.append((*lattice.sample(pa.array(texts), np.arange(3, dtype=np.uint64)), lattice.cum))
    assert np.allclose(found[0][2], found[1][2], atol=1e-5) and (found[0][0] == found[1][0]).all() and (found[0][1] == found[1][1]).all()
    ids, at, _ = found[0]
    assert lattice.decode(ids, at).to_pylist() == texts
    ends = np.cumsum(lattice.out_at[ids[: at[1]] + 1] - lattice.out_at[ids[: at[1]]])
    assert not set(range(192, 8000, 192)) <= set(ends.tolist())  # some piece spans a multiple of 192 bytes


# -- the pipeline


def test_pipeline(spark, data, docs, local):
    import corpus_pipeline

    table = docs
    for k, (name, stage) in enumerate(corpus_pipeline.STAGES):
        before = {r["doc_id"] for r in table.select("doc_id").collect()}
        out = stage(spark, table, data)
        path = f"{common.shared_folder(spark)}/{name}"
        out.write.parquet(path)
        rows = spark.read.parquet(path)
        after = {r["doc_id"] for r in rows.select("doc_id").collect()}
        assert after <= before
        if k < len(corpus_pipeline.STAGES) - 1:
            assert rows.columns == docs.columns
        if name == "near_duplicates":
            brute = brute_classes([(r["doc_id"], r["text"]) for r in table.collect()], 5, 80)
            assert after == {d for d, (_, c, _) in brute.items() if c == d}
        if name == "secret_scan":
            assert after == before and secrets.scan_documents(rows).where("n_access + n_hex > 0").count() == 0
        table = rows
    assert table.where("not lossless").count() == 0
    final = {r["doc_id"]: tuple(r["ids"]) for r in table.collect()}
    assert {r["doc_id"]: tuple(r["ids"]) for r in corpus_pipeline.run(spark, data).collect()} == final


def test_pipeline_stages_on_odd_rows(spark, odd, data):
    import corpus_pipeline

    for docs in (odd, odd.limit(0)):
        for _, stage in corpus_pipeline.STAGES:
            assert stage(spark, docs, data).count() <= docs.count()


def test_registered():
    import __spark_entry__ as entry

    names = entry.queries()
    assert all(sum(n.startswith(f"op{k}_") for n in names) == 1 for k in range(1, 11)) and "pipeline" in names
    assert not os.path.exists(os.path.join(os.path.dirname(entry.__file__), "word_bpe_49k.json"))
