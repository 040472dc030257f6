"""Operators on small fixtures: edge cases, brute force, exact round trips."""

import hashlib
import random
import time

import numpy as np
import pytest
from pyspark.sql import functions as F

from motif_engine.llm import exact_dedup, language_id, mixing, near_dedup, neighbours, quality, secrets, sentencepieces, suffix_dedup, toxicity

WORDS = "ship harbour lantern copper meadow violet engine carpet winter silver garden pocket".split()


def _text(seed: int, n: int = 80) -> str:
    rng = random.Random(seed)
    return " ".join(rng.choice(WORDS) + str(rng.randrange(50)) for _ in range(n))


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(i, _text(i), "en", f"s{i % 3}") for i in range(12)]
    rows += [(20, _text(1), "en", "s1"), (21, _text(1).upper(), "en", "s1"), (22, _text(2) + " tail", "en", "s2"), (22, _text(2) + " tail", "en", "s2")]
    rows += [(30, None, None, None), (31, "", "en", None), (None, _text(3), "en", "s0"), (32, "x" * 9000 + "é" * 50, "fr", "s0"), (33, " \n ", "fr", "s0")]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string").selectExpr("*", "1 as name", "2 as score", "3 as block", "4 as h")


@pytest.fixture(scope="module")
def empty(docs):
    return docs.where("false")


def _fold(t):
    return (t or "").translate(str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"))


def test_exact_dedup(docs, empty):
    for block in (16, 4096):
        got = exact_dedup.dedup(docs, block).collect()
        rows = docs.collect()
        groups = {}
        for r in rows:
            groups.setdefault(_fold(r.text), []).append(r.doc_id)
        assert len(got) == len(rows)
        by_sha = {hashlib.sha256(t.encode()).hexdigest(): ids for t, ids in groups.items()}
        for r in got:
            ids = by_sha[r.text_sha256]
            assert r.group_size == len(ids) and r.keep_id == max((i for i in ids if i is not None), default=None)
        assert sum(r.kept for r in got) == len(groups)
    assert exact_dedup.dedup(empty).count() == 0
    left = exact_dedup.without_copies(docs)
    assert left.columns == docs.columns and left.count() == len(groups)


def test_suffix_dedup(docs, empty):
    rows = [(r.doc_id if r.doc_id is not None else suffix_dedup.NOBODY, (r.text or "").encode()) for r in docs.collect()]
    want = []
    starts = {}
    for i, b in rows:
        for p in range(len(b) - 49):
            starts.setdefault(b[p : p + 50], []).append(i)
    for i, b in rows:
        gone = np.zeros(len(b), bool)
        for p in range(len(b) - 49):
            if min(starts[b[p : p + 50]]) < i:
                gone[p : p + 50] = True
        kept = bytes(c for c, g in zip(b, gone) if not g)
        want.append((None if i == suffix_dedup.NOBODY else i, len(b), int(gone.sum()), hashlib.sha256(kept).hexdigest()))
    got = [(r.doc_id, r.n_bytes, r.n_removed, r.kept_sha256) for r in suffix_dedup.dedup(docs).collect()]
    assert sorted(map(str, got)) == sorted(map(str, want))
    assert suffix_dedup.dedup(empty).count() == 0


def test_suffix_chunks_are_dense(spark):
    """A chunk moves three times; of prose it takes less than 0.4 of the bytes."""
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    n = sum(len((r.text or "").encode()) for r in docs.collect())
    assert sum(len(r.body) for r in suffix_dedup.chunks(docs.coalesce(1)).collect()) < 0.4 * n


def _shuffle_files(spark):
    files = spark.sparkContext._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager().getAllFiles()
    return {f for f in (files.apply(i).getName() for i in range(files.size())) if f.startswith("shuffle_")}


def test_suffix_passes_leave_no_shuffle_files(spark, docs):
    before = _shuffle_files(spark)
    rows = suffix_dedup.dedup(docs)  # all passes but the last have run
    for _ in range(100):
        if not (left := _shuffle_files(spark) - before):
            break
        time.sleep(0.1)
    assert not left
    assert rows.count() == docs.count()


def test_exploded_rows_are_not_broadcast(spark, docs, monkeypatch):
    seen = {}
    store = near_dedup.Stored

    def spy(df, tag):
        seen.setdefault(tag, df._jdf.queryExecution().sparkPlan().toString())
        return store(df, tag)

    monkeypatch.setattr(near_dedup, "Stored", spy)
    monkeypatch.setattr(near_dedup, "MOST_SENT", 0)
    near_dedup.near_duplicates(docs)
    for tag in ("near-buckets", "near-texts"):
        assert "SortMergeJoin" in seen[tag] and "Broadcast" not in seen[tag], tag


def test_suffix_anchors_do_not_depend_on_slices(monkeypatch):
    data = np.frombuffer(_text(7, 200).encode(), np.uint8)
    offsets = np.array([0, 333, 340, len(data)])

    def by_start():
        anchor, first, last, hashes = suffix_dedup.anchor_runs(data, offsets)
        return {p: (int(a), int(h)) for a, f, z, h in zip(anchor, first, last, hashes) for p in range(f, z + 1)}

    whole = by_start()
    monkeypatch.setattr(suffix_dedup, "SLICE", 100)
    assert by_start() == whole and len(whole) == len(data) - 49 - 49 - 7


def test_suffix_seeds_of_two_owners():
    hashes, owner = np.array([5, 3, 5, 3, 5, 9], np.uint64), np.array([1, 2, 1, 2, 4, 7])
    seeds, several = suffix_dedup._unique_seeds((None, np.arange(6), None, hashes), np.arange(7), owner)
    assert seeds.tolist() == [3, 5, 9] and several.tolist() == [False, True, False]


def test_loser_tree_sorts_and_counts_prefixes():
    rng = random.Random(3)
    for k in (1, 2, 5, 9):
        runs = [sorted(bytes(rng.choice(b"ab") for _ in range(rng.randint(0, 6))) for _ in range(rng.randint(0, 9))) for _ in range(k)]
        streams = [(r, [0] * bool(r) + [suffix_dedup._common(a, b) for a, b in zip(r, r[1:])]) for r in runs]
        got = [(runs[s][i], n) for s, i, n in suffix_dedup.merge_runs(streams)]
        assert [w for w, _ in got] == sorted(w for r in runs for w in r)
        assert all(n == suffix_dedup._common(a, b) for (a, _), (b, n) in zip(got, got[1:]))


def test_near_dedup(docs, empty):
    got = near_dedup.near_duplicates(docs).collect()
    assert len(got) == docs.count()
    by_id = {r.doc_id: r for r in got}
    assert by_id[20].class_id == 1 and by_id[22].class_id == 2 and by_id[5].class_size == 1
    assert by_id[30].kept and by_id[31].kept and by_id[None].kept
    assert near_dedup.near_duplicates(empty).count() == 0


def _weighted(text):
    words = text.split()
    size = min(5, len(words))
    counts = {}
    for j in range(len(words) - size + 1):
        counts[tuple(words[j : j + size])] = counts.get(tuple(words[j : j + size]), 0) + 1
    return {k: 1 + np.log(n) for k, n in counts.items()}


def _probability_jaccard(x, y):
    every = set(x) | set(y)
    return sum(1 / sum(max(x.get(j, 0) / x[i], y.get(j, 0) / y[i]) for j in every) for i in set(x) & set(y))


def _classes(rows, alike):
    label = {i: i for i, _ in rows}
    for a, b in alike:
        old, new = max(label[a], label[b]), min(label[a], label[b])
        label = {i: new if at == old else at for i, at in label.items()}
    return label


def test_near_dedup_equals_brute_force(spark):
    """Copies of copies with few to many words changed, passages that repeat unequally, and texts that share a passage only."""
    rows, rng = [], random.Random(11)
    common = [f"c{j}" for j in range(40)]
    for i in range(24):
        words = [f"b{i}x{j}" for j in range(120)] + [f"p{i}x{j}" for j in range(60)] * (1 + i % 3)
        for _ in range(4):
            rows.append((len(rows), " ".join(words + (common if i % 2 else []))))
            for j in rng.sample(range(5, 115), rng.randrange(1, 7)):
                words[j] = f"n{rng.random()}"
            words += words[-60:] * rng.randrange(0, 3)
    weights = {i: _weighted(t) for i, t in rows}
    similar = {(a, b): _probability_jaccard(weights[a], weights[b]) for a in weights for b in weights if a < b and a // 4 == b // 4}
    alike = {p for p, s in similar.items() if s >= 0.8}
    assert 30 < len(alike) < len(similar) - 20
    got = {r.doc_id: r for r in near_dedup.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    want = _classes(rows, alike)
    assert np.mean([got[i].class_id == want[i] for i in want]) >= 0.98
    assert all(r.kept == (r.class_id == i) for i, r in got.items())


def test_near_dedup_links_a_large_group_round_its_origin(spark):
    """Copies that are alike to their origin and mostly not to each other; the origin is neither first nor last."""
    rng, origin = random.Random(5), [f"w{j}" for j in range(200)]
    rows = []
    for i in range(300):
        words = origin[:]
        for j in rng.sample(range(200), 0 if i == 137 else 4):
            words[j] = f"n{i}x{j}"
        rows.append((i, " ".join(words)))
    weights = [_weighted(t) for _, t in rows]
    near = [i for i in range(300) if i != 137 and _probability_jaccard(weights[i], weights[137]) >= 0.8]
    got = {r.doc_id: r.class_id for r in near_dedup.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert len(near) > 200 and np.mean([got[i] == got[137] for i in near]) >= 0.99


def test_a_large_bucket_loses_no_link(spark):
    rng = random.Random(5)
    passage = [f"p{i}" for i in range(70)]
    rows = []
    for i in range(60):  # unlike texts with a common passage, each with a copy that is just alike enough
        own = [f"w{rng.randrange(10**6)}" for _ in range(60)]
        copy = list(own)
        copy[rng.randrange(5, 55)] = "changed"
        copy[-1] = "other"
        rows += [(2 * i, " ".join(passage + own)), (2 * i + 1, " ".join(passage + copy))]
    documents = spark.createDataFrame(rows, "doc_id long, text string")
    kept = near_dedup._Scratch()
    base = near_dedup.sketch(documents)
    reps = kept(base.select(F.col("doc_id").alias("node"), "bands", "low", "digest"), "test-reps")
    members = kept(reps.select(F.lit(1).cast("long").alias("key"), "node"), "test-bucket")  # one bucket of all
    linker = near_dedup._Linker(kept, documents, reps, members, 0.88, 240)
    linker.rest(members)
    got = {r.node: r.label for r in linker.labels.collect()}
    kept.drop()
    hashes = near_dedup.WordHashes()
    sets = [near_dedup.weighted_shingles(t.split(), hashes) for _, t in rows]
    root = list(range(len(rows)))
    for i in range(len(rows)):
        for j in range(i):
            if near_dedup.probability_jaccard(*sets[i], *sets[j]) >= 0.88:
                root = [min(root[i], root[j]) if x in (root[i], root[j]) else x for x in root]
    assert len(set(root)) < 80  # most copies are linked
    assert got == dict(enumerate(root))


def test_exact_join_bounds_lose_no_pair_and_list_few(spark):
    """Changed copies of one text: what differs counts on both sides, so those too far from the text meet hardly any other."""
    rng, origin = random.Random(7), [f"w{j}" for j in range(150)]
    rows = []
    for i in range(120):
        words = origin + origin[:20] * (i % 3 == 0)  # some shingles weigh more than 1
        for j in rng.sample(range(len(words)), i % 9):
            words[j] = f"n{i % 40}x{j}"
        rows.append((i, " ".join(words[: len(words) - i % 4])))
    hashes = near_dedup.WordHashes()
    sets = {i: near_dedup.weighted_shingles(t.split(), hashes) for i, t in rows}
    alike = {(i, j) for i in sets for j in sets if i < j and near_dedup.probability_jaccard(*sets[i], *sets[j]) >= 0.8}
    frame = near_dedup.shingle_sets(spark.createDataFrame(rows, "node long, text string")).withColumn("label", F.col("node")).select("node", "label", "shingles", "weights")
    at = near_dedup._prefixes(frame, 0.8, near_dedup._frequent(frame)).select("element", "node", F.struct("before", "weight", "size", "rest").alias("at")).cache()
    x, y = (at.select("element", F.col("node").alias(s), F.col("at").alias(f"at{s}")) for s in "xy")
    pairs = x.join(y, "element").where("x < y")
    by_place = F.col("atx.before") / (F.col("atx.weight") - F.col("atx.before")) + F.col("aty.before") / (F.col("aty.weight") - F.col("aty.before")) <= 1 / 0.8 - 1 + 1e-5
    listed = {(r.x, r.y) for r in pairs.where(near_dedup._may_be_alike(F.col("atx"), F.col("aty"), 0.8)).collect()}
    assert 100 < len(alike) and alike <= listed
    before = pairs.where(by_place).select("x", "y").distinct().count()
    assert len(listed - alike) < 0.7 * (before - len(alike))


def test_near_dedup_with_repeated_ids(spark):
    a, b = _text(50), _text(51)
    frame = spark.createDataFrame([(5, a, 1), (5, b, 2), (3, b, 3), (7, a + " and one more", 4), (9, None, 5)], "doc_id long, text string, gone_id int")
    got = {(r.doc_id, r.class_id, r.class_size, r.kept) for r in near_dedup.near_duplicates(frame).collect()}
    assert got == {(5, 5, 2, True), (5, 3, 2, False), (3, 3, 2, True), (7, 5, 2, False), (9, 9, 1, True)}
    left = near_dedup.one_of_each(frame)
    assert left.columns == frame.columns and {r.gone_id for r in left.collect()} == {1, 3, 5}


def test_near_dedup_of_a_very_long_text(spark):
    rng = random.Random(1)
    long = " ".join(f"w{rng.randrange(10**6)}" for _ in range(120_000))
    frame = spark.createDataFrame([(1, long), (2, long[:-40]), (3, long[: len(long) // 2])], "doc_id long, text string")
    assert {r.doc_id: r.class_id for r in near_dedup.near_duplicates(frame).collect()} == {1: 1, 2: 1, 3: 3}


def test_exact_probability_jaccard():
    rng = np.random.default_rng(3)
    for _ in range(20):
        x, y = ({int(k): float(w) for k, w in zip(rng.choice(40, n, replace=False), 1 + np.log(rng.integers(1, 30, n)))} for n in (20, 30))
        sides = [(np.array(sorted(d), np.uint64), np.array([d[k] for k in sorted(d)])) for d in (x, y)]
        assert near_dedup.probability_jaccard(*sides[0], *sides[1]) == pytest.approx(_probability_jaccard(x, y))


def test_probability_of_agreement_is_the_weighted_similarity():
    rng = np.random.default_rng(1)
    elements = rng.integers(1, 2**62, 300).astype(np.uint64)
    a, b = elements[:250], elements[50:]
    wa, wb = 1 + np.log(rng.integers(1, 60, 250)), 1 + np.log(rng.integers(1, 60, 250))
    signed = near_dedup.signatures(np.concatenate([a, b]), np.concatenate([wa, wb]), np.repeat([0, 1], 250), 2, 4096)
    want = _probability_jaccard(dict(zip(a.tolist(), wa)), dict(zip(b.tolist(), wb)))
    assert abs((signed[0] == signed[1]).mean() - want) < 0.03


def test_mixing(docs, empty):
    rows = mixing.mix(docs).collect()
    assert len(rows) == docs.count() and all(0 <= r.taken <= 3 * r.size for r in rows)
    assert sum({r.source: r.target for r in rows}.values()) == pytest.approx(sum(r.size for r in rows))
    assert all(r.target <= 3 * r.source_size + 1e-9 for r in rows)
    assert mixing.mix(empty).count() == 0
    assert mixing.repeated(docs).columns == docs.columns and mixing.repeated(docs).count() == sum(r.copies for r in rows)


def test_columns_of_any_name_come_through(spark):
    names = "col s base threshold h mix_hash mix_times text_sha _sha quality_score quality_ok gone_id key".split()
    frame = spark.createDataFrame([(i, _text(i % 3), "a" if i else None, *range(len(names))) for i in range(6)], "doc_id long, text string, source string, " + ", ".join(f"`{n}` int" for n in names))
    for step in (mixing.repeated, exact_dedup.without_copies, near_dedup.one_of_each):
        got = step(frame)
        assert got.columns == frame.columns and {tuple(r[3:]) for r in got.collect()} == {tuple(range(len(names)))}
    import corpus_pipeline

    labels = spark.createDataFrame([(i, 1) for i in range(6)], "doc_id long, quality int")
    model = quality.train(frame.select("doc_id", "text"), labels)
    scored = quality.score(frame, model, names=("mine", "mine_ok"))
    assert scored.columns == [*frame.columns, "mine", "mine_ok"] and corpus_pipeline.ORACLE_SQL is None


def test_pipeline_stages_on_odd_rows(spark, tmp_path):
    """Nulls in any column, an empty text, repeated rows and ids, clashing names, and an empty table."""
    import corpus_pipeline

    rows = [(i, _text(i), "en", f"s{i % 2}", 1.0) for i in range(30)] + [(40, None, None, None, None), (None, _text(2), "en", "s0", 1.0), (41, "", "en", "s1", 2.0), (3, _text(3), "en", "s1", 3.0), (3, _text(9), "en", "s1", 3.0)]
    full = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, quality_score double")
    spark.createDataFrame([(i, i % 2, 0) for i in range(20)], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    for name, stage in corpus_pipeline.STAGES[:-1]:
        got = stage(spark, full, str(tmp_path))
        assert got.columns == full.columns and got.count() > 0, name
        assert stage(spark, full.where("false"), str(tmp_path)).count() == 0, name
    by_text = {}
    for r in rows:
        by_text.setdefault(_fold(r[1]), []).append(r[0])
    kept = corpus_pipeline.drop_exact_copies(spark, full, str(tmp_path)).collect()
    assert len(kept) == len(by_text) and all(r.doc_id == max((i for i in by_text[_fold(r.text)] if i is not None), default=None) for r in kept)
    ids = corpus_pipeline.tokens(spark, full, str(tmp_path))
    assert ids.count() == len(rows) and all(r.roundtrip for r in ids.collect())


def test_secrets(spark, empty):
    key = "q7Rz81LmXw04TbVn65Ks"
    text = f"é Password: \"{'a1' * 8}\" x token=short AKIA{'B7' * 8} deadbeefdeadbeef0 id {key} and notasecretjustaverylongword {'z' * 30}"
    rows = {r.doc_id: r for r in secrets.scan(spark.createDataFrame([(1, text), (2, None), (3, "")], "doc_id long, text string")).collect()}
    assert {s.kind for s in rows[1]["base"]} == {"assign", "access", "hex"}
    assert [s.hit for s in rows[1]["added"]] == [key]
    for s in rows[1]["all"]:
        assert text[s.start : s.end] == s.hit
    assert rows[2]["all"] == [] and rows[3]["all"] == [] and secrets.scan(empty).count() == 0


def test_secrets_equal_brute_force(spark):
    """Base spans by plain regular expressions, added ones by counting each window anew; many matches and runs in one text."""
    import re

    rng, alphabet = random.Random(9), "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/_=-"
    token = lambda n, a=alphabet[:62]: "".join(rng.choice(a) for _ in range(n))
    texts = [" ".join(rng.choice([f"token={token(14)}", f"AKIA{token(15, alphabet[:26])}", token(18, "0123456789abcdef"), token(26), token(24, alphabet), "plain-words_and/paths", "é" * 3, f"API_KEY : '{token(12)}'"]) for _ in range(rng.randrange(0, 700))) for _ in range(6)]
    got = {r.doc_id: r for r in secrets.scan(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()}

    def entropy(run):
        best = 0.0
        for i in range(len(run) - 19):
            counts = np.unique(list(run[i : i + 20]), return_counts=True)[1] / 20
            best = max(best, float(-(counts * np.log2(counts)).sum()))
        return best

    plain, unspoken = re.compile(secrets.PLAIN), re.compile(secrets.UNSPOKEN)
    for i, text in enumerate(texts):
        base = [(m.start(), m.end(), "assign") for m in re.finditer(secrets.ASSIGN, text) if len(m[2]) >= 12]
        base += [(m.start(), m.end(), "access") for m in re.finditer(secrets.ACCESS, text)] + [(m.start(), m.end(), "hex") for m in re.finditer(secrets.HEX, text)]
        base.sort(key=lambda s: (s[0], secrets.KINDS.index(s[2])))
        assert [(s.start, s.end, s.kind) for s in got[i]["base"]] == base
        added = []
        for m in re.finditer(secrets.RUN, text):
            if any(re.search(p, m[0]) for p in secrets.ALLOWED) or all(plain.search(x) and not unspoken.search(x) for x in re.split(secrets.SEPARATORS, m[0])):
                continue
            bits = entropy(m[0])
            least = next(b for p, b in secrets.CLASSES if re.search(p, m[0]))
            if abs(bits - least) < 1e-9:
                continue
            if bits >= least and not any(s <= m.start() and e >= m.end() for s, e, _ in base):
                added.append((m.start(), m.end()))
        assert [(s.start, s.end) for s in got[i]["added"]] == added


def test_secrets_in_very_long_runs(spark):
    rng = random.Random(2)
    base64 = "".join(rng.choice("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/") for _ in range(100_000)) + "Q"
    rows = [(1, "x " + base64.lstrip("+/")), (2, "a1-" * 33_333 + "a1"), (3, "-" * 100_000), (4, "ab " * 100_000)]
    got = {r.doc_id: r.added for r in secrets.scan(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert [s.end for s in got[1]] == [len(rows[0][1])] and got[2] == got[3] == got[4] == []


def test_secrets_recall_of_planted_tokens(spark):
    rng = random.Random(6)
    kinds = {"alnum": "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789", "upper": "ABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789", "letters": "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz"}
    rows = [(i, "see " + "".join(rng.choice(a) for _ in range(n)) + " there") for i, (a, n) in enumerate((a, n) for a in kinds.values() for n in (20, 32, 40) for _ in range(100))]
    got = secrets.scan(spark.createDataFrame(rows, "doc_id long, text string")).where("size(added) = 1").count()
    assert got >= 0.95 * len(rows)


def test_language_model_code_lengths():
    model = language_id.PpmModel.train({"a": [b"the cat sat on the mat " * 20], "b": [b"der hund und die katze " * 20]})
    texts = [b"the mat", b"die katze", b"zzz"]
    offsets = np.cumsum([0, *map(len, texts)])
    flat = np.frombuffer(b"".join(texts), np.uint8)
    bits = model.code_lengths(flat, offsets)
    assert bits[0].argmin() == 0 and bits[1].argmin() == 1
    assert np.allclose(bits, model.code_lengths(flat, offsets, step=3), rtol=1e-4)


def test_language_query_edges(docs, empty):
    got = {r.doc_id: r for r in language_id.predict(docs, language_id.train(docs)).collect()}
    assert got[30].lang_pred == "und" and got[31].lang_pred == "und" and got[33].score == 0 and got[5].lang_pred == "en"
    assert language_id.predict(empty, language_id.train(empty)).count() == 0


def test_quality_and_toxicity_edges(spark, docs, empty):
    labels = spark.createDataFrame([(i, i % 2, i % 2) for i in range(12)] + [(20, None, None)], "doc_id long, quality int, toxic int")
    scored = quality.score(docs, quality.train(docs, labels))
    assert scored.count() == docs.count() and scored.columns[: len(docs.columns)] == docs.columns
    assert all(0 <= r.quality_score <= 1 for r in scored.collect())
    tox = toxicity.score(docs, toxicity.train(docs, labels)).collect()
    assert len(tox) == docs.count() and all(0 <= r.score <= 1 for r in tox)
    assert quality.score(empty, quality.train(empty, labels)).count() == 0
    assert toxicity.score(empty, toxicity.train(empty, labels)).count() == 0


def test_toxicity_thresholds_keep_the_real_share(spark):
    """One mark is common in toxic texts and not rare in others; at the real share of 4 % it does not pay to flag it alone."""
    rng, rows, labels = random.Random(4), [], []
    for i in range(6000):
        toxic = int(rng.random() < 0.04)
        words = [rng.choice(WORDS) for _ in range(12)]
        words += ["vile"] * (rng.random() < (0.9 if toxic else 0.3)) + ["awful"] * (rng.random() < (0.5 if toxic else 0.002))
        rows.append((i, " ".join(words)))
        labels.append((i, toxic))
    docs, given = spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame(labels, "doc_id long, toxic int")
    flagged = {r.doc_id for r in toxicity.score(docs, toxicity.train(docs, given, most_rows=300)).where("predicted = 1").collect()}
    clean = [i for i, toxic in labels if not toxic]
    assert len(flagged & set(clean)) < 0.04 * len(clean)
    assert sum(toxic for i, toxic in labels if i in flagged) > 0.3 * sum(toxic for _, toxic in labels)


def test_neighbours_reach_brute_force(spark):
    rng = np.random.default_rng(2)
    x = rng.normal(size=(600, 16))
    x[300:340] = x[0]
    rows = [(i, [float(v) for v in r]) for i, r in enumerate(x)] + [(700, None), (750, [0.0] * 16), (800, [float("nan")] * 16)]
    got = neighbours.search(spark.createDataFrame(rows, "vec_id long, embedding array<float>")).collect()
    x = x.astype("f4").astype("f8")
    unit = x / np.linalg.norm(x, axis=1, keepdims=True)
    hit = 0
    for q in range(0, 600, 50):
        s = unit @ unit[q]
        s[q] = -2
        best = {int(i) for i in np.lexsort((np.arange(600), -s.round(12)))[:5]}
        hit += len(best & {r.vec_id for r in got if r.query_id == q})
    assert hit >= 0.9 * 60 and not {r.query_id for r in got} & {700, 750, 800}
    none = spark.createDataFrame([], "vec_id long, embedding array<float>")
    assert neighbours.search(none).count() == 0


def test_neighbours_of_outliers_and_small_groups_are_found(spark):
    rng = np.random.default_rng(8)
    x = [c + rng.normal(size=16) * 0.05 for c in rng.normal(size=(12, 16)) for _ in range(160)]
    for size in (1, 2, 3, 4) * 12:
        centre = rng.normal(size=16)
        x += [centre + rng.normal(size=16) * (1e-7 if size % 2 else 0) for _ in range(size)]
    rows = [(3 * i, [float(v) for v in r]) for i, r in enumerate(x)] + [(3 * i + 1, [1.0, 2.0]) for i in range(5)]
    frame = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    got = {}
    for r in neighbours.search(frame, every=3).collect():
        got.setdefault(r.query_id, set()).add(r.vec_id)
    assert set(got) == {3 * i for i in range(len(x))} and all(len(ids) == 5 for ids in got.values())
    unit = np.array(x) / np.linalg.norm(x, axis=1, keepdims=True)
    alike = (unit @ unit.T).round(12)
    np.fill_diagonal(alike, -2)
    order = np.argsort(-alike, 1, kind="stable")
    odd = range(12 * 160, len(x))
    assert np.mean([len({3 * int(j) for j in order[i, :5]} & got[3 * i]) / 5 for i in odd]) > 0.9
    # A tight group's own centroid, and no list near it.
    one = neighbours.CentroidGraph.build(np.eye(40))
    opened = neighbours.open_lists(spark.createDataFrame([(1, [1.0] + [0.0] * 39)], "vec_id long, v array<double>"), one, 30, 1.6, np.ones(40, int), 20)
    assert opened.count() >= 20


def test_neighbours_with_repeated_ids_and_short_lists(spark):
    rng = np.random.default_rng(3)
    rows = [(0, [1.0, 0.0, 0.0])] + [(1, [1.0, 0.001, 0.0])] * 30 + [(i, [1.0, *map(float, rng.normal(size=2))]) for i in range(2, 7)]
    got = neighbours.search(spark.createDataFrame(rows, "vec_id long, embedding array<double>")).collect()
    assert len({r.vec_id for r in got}) == 5 and [r.vec_id for r in got if r["rank"] == 1] == [1]


def test_pieces_equal_the_library(docs, empty):
    import os

    if not os.path.exists(sentencepieces.MODEL):
        pytest.skip("no vocabulary file")
    import sentencepiece

    table = sentencepieces.PieceTable.load()
    sp = sentencepiece.SentencePieceProcessor(model_file=sentencepieces.MODEL)
    got = sentencepieces.encode(docs, table)
    rows = sorted(map(str, ((r.doc_id, list(r.ids)) for r in got.collect())))
    assert rows == sorted(map(str, ((r.doc_id, sp.encode(r.text or "")) for r in docs.collect())))
    assert all(r.roundtrip for r in got.collect())
    assert sorted(r.text for r in sentencepieces.decode(got, table).collect()) == sorted(r.text or "" for r in docs.collect())
    assert sentencepieces.encode(empty, table).count() == 0
    # With a small dictionary, most ids come through the join.
    assert sorted(map(str, ((r.doc_id, list(r.ids)) for r in sentencepieces.encode(docs, table, most=20).collect()))) == rows


def test_viterbi_fold_equals_plain_one(spark):
    pieces = {c: (i, -3.0) for i, c in enumerate("abc")} | {"ab": (3, -2.5), "bc": (4, -2.4), "abc": (5, -9.0)}
    table = sentencepieces.PieceTable(pieces, list(range(10, 266)), [], 3, "unigram")
    units = ["a", "abc", "abcab", "bcbc", "axc"]
    got = sentencepieces.encode_units(spark.createDataFrame([(u,) for u in units], "unit string"), table).collect()
    assert {r.unit: tuple(r.ids) for r in got} == {u: table.encode_unit(u) for u in units}
