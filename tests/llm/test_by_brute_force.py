"""Operators without SQL against enumeration on small inputs, and the dealt methods' own figures."""

import itertools
import math
import random
import re

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from pathforest.llm import license_scan, line_quality, onebit_search, packing, secret_scan, shingle_join, vector_dedup
from pathforest.llm.components import components


def texts(spark, rows, **extra):
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    for name, value in extra.items():
        df = df.withColumn(name, F.lit(value))
    return df


def vectors_of(spark, path):
    rows = {r.vec_id: np.array(r.embedding, np.float64) for r in spark.read.parquet(path).collect()}
    ids = np.array(sorted(rows))
    return ids, np.array([rows[i] for i in ids])


# ---------------------------------------------------------------- vectors


def test_codes_choose_few_candidates(spark, sf_dir):
    path = sf_dir.replace("0.001", "0.1") + "/embeddings.parquet"
    table, (ids, x) = spark.read.parquet(path), vectors_of(spark, path)
    index, _, coder = onebit_search.build_index(table)
    asked = index.where("least % 20 = 0").select(F.col("row").alias("query"), "vector")
    left, small = onebit_search.survivors(index, asked, coder, 21, codes=300, queries=30)
    share = left.select(F.sum(F.size("queries"))).first()[0] / (index.count() * asked.count())
    assert small and 0 < share <= 0.2
    got = {}
    for r in onebit_search.search(table, F.col("id") % 20 == 0, 20, codes=300, queries=30).collect():
        got.setdefault(r.query_id, {})[r.vec_id] = r.score
    hits = 0
    for q in ids[ids % 20 == 0]:
        score = x @ x[ids == q][0]
        order = [int(ids[i]) for i in np.lexsort((ids, -score)) if ids[i] != q][:20]
        hits += len(set(order) & set(got[q]))
        assert len(got[q]) == 20 and all(abs(got[q][v] - score[ids == v][0]) < 1e-12 for v in got[q])
    assert hits / (20 * len(got)) >= 0.95


def test_estimates_keep_their_bounds():
    rng = np.random.default_rng(4)
    x = rng.standard_normal((400, 48)) * rng.uniform(0.1, 10, (400, 1))
    x[7] = 0.0
    coder = onebit_search.Coder(onebit_search.fit_centres(x))
    codes = coder.encode(x)
    errors = []
    for q, (value, spread) in zip(x[:50], coder.estimates(codes, x[:50]), strict=True):
        errors.append(np.abs(value - x @ q) / np.maximum(spread, 1e-6 * (1 + np.linalg.norm(q))))
    assert np.mean(np.array(errors) <= 1.5) > 0.8 and np.mean(np.array(errors) <= 3) > 0.98


@pytest.mark.parametrize("few", [False, True])
def test_search_with_copies_ties_and_odd_rows(spark, monkeypatch, few):
    if few:
        monkeypatch.setattr(onebit_search, "BROADCAST_BYTES", 0)  # queries are joined by shuffle
    rng = np.random.default_rng(6)
    base = rng.integers(-2, 3, (12, 4)).astype(float)
    rows = [(i, base[i % 12].tolist()) for i in range(60)] + [(60, [0.0] * 4), (61, None), (62, [float("inf"), 0.0, 0.0, 0.0]), (None, [1.0] * 4), (63, [None, 1.0, 1.0, 1.0]), (3, [2.0, 2.0, 2.0, 2.0])]
    df = spark.createDataFrame(rows, "vec_id bigint, embedding array<double>").withColumn("row", F.lit("x")).withColumn("score", F.lit(1))
    got = {}
    for r in onebit_search.search(df, F.col("id") % 5 == 0, k=7, width=50.0, codes=5, queries=3).orderBy("query_id", "rank").collect():
        got.setdefault(r.query_id, []).append((r.vec_id, r.score))
    good = [(i, np.array(v)) for i, v in rows if i is not None and v and None not in v and np.isfinite(v).all() and np.any(v)]
    assert set(got) == {i for i, _ in good if i % 5 == 0}
    for q, found in got.items():
        own = next(v for i, v in good if i == q)
        want = sorted(((-float(own @ v), i) for i, v in good if i != q))[:7]
        assert [(round(-s, 9), i) for i, s in found] == [(round(s, 9), i) for s, i in want]
    with pytest.raises(ValueError):
        onebit_search.search(df, F.col("id") % 5 == 0, k=0)


def test_cells_visit_few_and_lose_nothing(spark):
    rng = np.random.default_rng(8)
    x = rng.standard_normal((700, 32))
    x = np.concatenate((x, x[:200] + rng.normal(0, 0.18, (200, 32)), x[:50]))
    df = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id bigint, embedding array<double>")
    u = x / np.linalg.norm(x, axis=1, keepdims=True)
    near = u @ u.T >= 0.95
    np.fill_diagonal(near, False)
    exact = {r.vec_id: r.n_links for r in vector_dedup.near_duplicates(df, per_cell=64, block=50, reach="exact").collect()}
    assert [exact[i] for i in range(len(x))] == near.sum(axis=1).tolist()
    usual = vector_dedup.near_duplicates(df, per_cell=64, block=50).agg(F.sum("n_links")).first()[0]
    assert 0.98 * near.sum() <= usual <= near.sum()
    centres = vector_dedup.spherical_kmeans(u, 12)
    home = np.argmax(u @ centres.T, axis=1)
    depth = vector_dedup.border_depth(u, home, centres)
    visits = (depth <= vector_dedup.border_reach(0.95, 32)).sum(axis=1) - 1
    assert visits.mean() <= 3 and visits.mean() < (depth <= vector_dedup.border_reach(0.95, 32, "exact")).sum(axis=1).mean() - 1


def test_repeated_ids_are_vectors_of_their_own(spark):
    rows = [(5, [1.0, 0.0]), (5, [0.0, 1.0]), (3, [1.0, 0.0]), (9, [0.0, 1.0]), (None, [1.0, 0.0]), (7, [float("inf"), 1.0])]
    df = spark.createDataFrame(rows, "vec_id bigint, embedding array<double>")
    got = sorted((tuple(r) for r in vector_dedup.near_duplicates(df).collect()), key=str)
    assert got == sorted([(5, 1, 3, False), (5, 1, 5, True), (3, 1, 3, True), (9, 1, 5, False), (None, 0, None, True), (7, 0, 7, True)], key=str)


def test_hot_links_equal_plain_ones(spark, monkeypatch):
    from pathforest.llm import components as module

    rng = random.Random(2)
    links = [(1, i) for i in range(2, 90)] + [(rng.randrange(100, 200), rng.randrange(100, 200)) for _ in range(60)]
    df = spark.createDataFrame(links, "a bigint, b bigint")
    plain = {r.id: r.component for r in components(df).collect()}
    monkeypatch.setattr(module, "SALTS", 3)
    assert {r.id: r.component for r in components(df).collect()} == plain and plain[89] == 1


# ---------------------------------------------------------------- shingles


def brute_components(rows):
    sets = {}
    for i, t in rows:
        words = "".join(c.lower() if "A" <= c <= "Z" else c for c in t or "").split()
        found = {tuple(words[k : k + 5]) for k in range(len(words) - 4)} if len(words) >= 5 else {tuple(words)} if words else set()
        sets.setdefault(i, []).append(found)
    label = {i: i for i in sets}
    for a, b in itertools.combinations(sets, 2):
        if any(x and y and 100 * len(x & y) >= 75 * len(x | y) for x in sets[a] for y in sets[b]):
            low, high = sorted((label[a], label[b]))
            label = {k: low if v == high else v for k, v in label.items()}
    return label


@pytest.mark.parametrize("hot", [False, True])
def test_groups_of_one_prefix_and_repeated_ids(spark, monkeypatch, hot):
    if hot:
        for name, value in {"HOT_ROWS": 2, "BLOCK_DOCS": 7, "BLOCK_SHINGLES": 900, "CHUNK_DOCS": 20, "RANGE_SHINGLES": 200}.items():
            monkeypatch.setattr(shingle_join, name, value)
    rng = random.Random(12)
    base = [f"w{i}" for i in range(130)]
    rows = []
    for k in range(60):  # near copies of one text, of many sizes
        words = list(base)
        for _ in range(rng.randrange(0, 5)):
            words[rng.randrange(len(words))] = f"x{rng.randrange(50)}"
        rows.append((k, " ".join(words[: rng.randrange(80, 131)])))
    rows += [(100 + k, rows[k % 7][1].upper()) for k in range(30)]
    rows += [(3, "another text under an id that is there"), (200, "another text under an id that is there"), (None, rows[0][1]), (201, None), (202, "  "), (203, "one two"), (204, "One two")]
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in shingle_join.shingle_components(texts(spark, rows, component_id=1, n="x")).collect() if r.doc_id is not None}
    want = brute_components([r for r in rows if r[0] is not None])
    assert {i: c for i, (_, c) in got.items()} == want
    assert len(set(want.values())) < len(want)


def test_group_pairs_never_lose_a_link():
    rng = random.Random(3)
    for _ in range(200):
        universe = list(range(1, 60))
        sets = [np.array(sorted(rng.sample(universe, rng.randrange(8, 40))), np.uint64) for _ in range(8)]
        sizes = np.array([len(s) for s in sets])
        lengths = [shingle_join.prefix_length(int(n)) for n in sizes]
        prefixes = [s[:k] for s, k in zip(sets, lengths, strict=True)]
        may = shingle_join.group_pairs(sizes, sizes - np.array(lengths), prefixes, 0)
        for a, b in itertools.combinations(range(8), 2):
            assert may[a, b] or not shingle_join.is_linked(sets[a], sets[b])


# ---------------------------------------------------------------- quality


def test_forward_backward_equals_enumeration():
    rng = np.random.default_rng(1)
    lines = np.array([1, 4, 2, 5, 1])
    unary, transitions = rng.normal(size=(lines.sum(), 2)), rng.normal(size=(2, 2))
    both, pairs, log_z = line_quality._forward_backward(unary, transitions, lines)
    want_both, want_pairs, want_z, begin = np.zeros_like(unary), np.zeros((2, 2)), 0.0, 0
    for n in lines:
        weights, own, between = 0.0, np.zeros((n, 2)), np.zeros((2, 2))
        for states in itertools.product((0, 1), repeat=int(n)):
            w = math.exp(sum(unary[begin + t, s] for t, s in enumerate(states)) + sum(transitions[a, b] for a, b in itertools.pairwise(states)))
            weights += w
            for t, s in enumerate(states):
                own[t, s] += w
            for a, b in itertools.pairwise(states):
                between[a, b] += w
        want_both[begin : begin + n], want_z = own / weights, want_z + math.log(weights)
        want_pairs += between / weights
        begin += n
    assert np.allclose(both, want_both) and np.allclose(pairs, want_pairs) and np.isclose(log_z, want_z)


def test_quality_is_the_length_weighted_mean_of_marginals():
    rng = np.random.default_rng(3)
    features, weight, lines = line_quality.line_features(["good line\nother line here", "x", "a b\n\nc d e f"])
    field = line_quality.Field(rng.normal(size=(line_quality.WIDTH, 2)), rng.normal(size=(2, 2)), np.zeros(line_quality.WIDTH), np.ones(line_quality.WIDTH))
    marginal = field.marginals(features, lines)
    cuts = np.cumsum(lines)[:-1]
    want = [np.average(m, weights=w) for m, w in zip(np.split(marginal, cuts), np.split(weight, cuts), strict=True)]
    assert np.allclose(field.quality(features, weight, lines), want)


def test_long_labelled_texts_count_whole(spark, monkeypatch):
    long = "\n".join(["a fine line of words that reads well"] * 300 + ["#### $$$$ !!!! ||||"] * 900)
    docs = texts(spark, [(1, long), (2, "a fine line of words that reads well"), (3, long), (4, None)])
    labels = spark.createDataFrame([(1, 0), (2, 1), (3, 0), (4, 1), (None, 1), (5, None)], "doc_id bigint, quality int")
    field = line_quality.learn(docs, labels)
    scores = {r.doc_id: r.score for r in line_quality.score_documents(docs, field).collect()}
    assert scores[1] == scores[3] < 0.5 < scores[2]
    monkeypatch.setattr(line_quality, "SAMPLE_LINES", 100)  # the long ones no longer fit, whole ones that do are taken
    assert line_quality.learn(docs, labels).shift > 0


# ---------------------------------------------------------------- secrets


def test_secrets_by_shape_and_by_words_around(spark):
    rng = random.Random(3)
    alnum = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789"
    some = lambda n, a=alnum: "".join(rng.choice(a) for _ in range(n))
    hexa = lambda: some(40, "0123456789abcdef")
    ghp, named, aws = "ghp_" + some(36), hexa(), "AKIA" + some(16, "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567")
    planted = {
        1: ('password = "hunter2!x9"', "hunter2!x9"), 2: (f"lorem {ghp} ipsum", ghp), 3: ("at postgres://admin:s3cr3tPw9@db.internal:5432/main now", "s3cr3tPw9"),
        4: (f"the value {named} is the api key here", named), 5: (f"export AWS_ID {aws}", aws), 6: (f'token = "{named}"', named), 7: (f"Authorization: Bearer {named}", named),
    }
    plain = [f"commit {hexa()} fixed it", f"{hexa()} is the commit", "see https://example.com:8080/some/path/thing.html", "Donaudampfschifffahrtsgesellschaft", "/usr/lib/python/site-packages/x.py", "x" * 300000, None, ""]
    rows = [(i, t) for i, (t, _) in planted.items()] + [(100 + i, t) for i, t in enumerate(plain)] + [(1, planted[1][0])]
    found = [(r.doc_id, r.secret) for r in secret_scan.find_secrets(texts(spark, rows, probability=1, at="y")).collect()]
    assert sorted(found) == sorted([(i, s) for i, (_, s) in planted.items()] + [(1, planted[1][1])])
    # the place is that of the accepted occurrence
    twice = f"commit {named} came, then  token = \"{named}\" and more " + "word " * 50000
    one = secret_scan.find_secrets(texts(spark, [(1, twice)])).where(F.col("secret") == named).first()
    assert one.start == twice.index(f'"{named}') + 1 and one.occurrences == 1


@pytest.mark.parametrize(
    ("pattern", "least"),
    # without hexadecimal secrets, the fit knows such strings as digests only
    [(r"^[0-9a-f]{32,}$", 0.65), (r"=$", 0.8), (r"^[A-Za-z0-9]+\.[A-Za-z0-9]+\.", 0.8), (r"^[A-Z0-9]{16,24}$", 0.8)],
)
def test_shapes_that_were_held_out(spark, pattern, least):
    findings = secret_scan.labelled_findings(2400, seed=21)
    held = [f for f in findings if f[1] and re.search(pattern, f[2])]
    forest = secret_scan.fit_forest(*secret_scan.training_features(spark, [f for f in findings if f not in held]))
    x, y = secret_scan.training_features(spark, held)
    votes = np.array([np.mean([t.predict(r) for t in forest]) for r in x[y == 1]])
    assert len(held) > 20 and (votes >= 0.5).mean() > least


def test_planted_secrets_of_the_tables(spark, sf_dir):
    docs = spark.read.parquet(sf_dir.replace("0.001", "0.01") + "/documents.parquet")
    planted = {(r.doc_id, r.s) for r in docs.select("doc_id", F.explode(F.expr(r"""regexp_extract_all(text, '(?i)token = "([0-9a-f]{40})"', 1)""")).alias("s")).collect()}
    found = {(r.doc_id, r.secret) for r in secret_scan.find_secrets(docs).collect()}
    assert planted and found == planted


# ---------------------------------------------------------------- licenses


def test_containment_over_all_windows(spark):
    rng = random.Random(9)
    notices = tuple((f"n{k}", " ".join(f"v{rng.randrange(40)}" for _ in range(n))) for k, n in enumerate((5, 9, 14, 30)))
    rows = []
    for d in range(60):
        words = [f"v{rng.randrange(40)}" for _ in range(rng.randrange(0, 60))]
        template = notices[d % 4][1].split()
        kept = list(template)
        for _ in range(rng.randrange(0, 3)):
            kept[rng.randrange(len(kept))] = "zz"
        rows.append((d, " ".join(words[: len(words) // 2] + kept + words[len(words) // 2 :])))
    got = {(r.doc_id, r.template_id): r.containment for r in license_scan.scan_licenses(texts(spark, rows), notices).collect()}
    want = {}
    for d, t in rows:
        words = license_scan.words_of(t)
        for i, (_, notice) in enumerate(notices):
            template = license_scan.words_of(notice)
            shingles = license_scan.shingles_of(template)
            # every run of as many words as the template has: the operator's windows hold each of them
            best = max((len(license_scan.shingles_of(words[a : a + len(template)]) & shingles) for a in range(max(1, len(words) - len(template) + 1))), default=0) / len(shingles)
            if best >= license_scan.CONTAINMENT:
                want[d, i] = best
    assert set(got) >= set(want) and all(got[k] >= want[k] - 1e-12 for k in want)
    for (d, i), value in got.items():  # and none that the widest window around it does not hold
        whole = license_scan.shingles_of(license_scan.words_of(dict(rows)[d])) & license_scan.shingles_of(license_scan.words_of(notices[i][1]))
        assert len(whole) / len(license_scan.shingles_of(license_scan.words_of(notices[i][1]))) >= value >= license_scan.CONTAINMENT
    again = texts(spark, [(1, "MIT license " * 3), (1, "MIT license"), (2, "word " * 200000 + "CC BY NC ND")], template_id=5, windows="x")
    short = {(r.doc_id, r.license) for r in license_scan.scan_licenses(again, (("a", "MIT license"), ("b", "CC BY NC ND"))).collect()}
    assert short == {(1, "a"), (2, "b")}


# ---------------------------------------------------------------- packing


def test_added_tokens_in_a_batch():
    from pathforest import _tokenizer_assets as P

    encoder = packing.WordEncoder(P.path("word_bpe_49k.json"))
    ids, counts = encoder.encode_column(pa.array(["a <|endoftext|>", None, "b", "<|startoftext|>"]))
    assert counts.tolist() == [2, 0, 1, 1] and ids[1] == 49407


# ---------------------------------------------------------------- pipeline


def test_pipeline_stages_on_odd_rows(spark, sf_dir):
    import corpus_pipeline

    good = " ".join(r.text for r in spark.read.parquet(f"{sf_dir}/documents.parquet").where("lang = 'en'").orderBy("doc_id").limit(3).collect())
    secret = good + ' token = "0123456789abcdef0123456789abcdef01234567" end'
    rows = [(1, good), (1, good), (2, good.upper()), (3, None), (4, ""), (None, good), (5, secret), (6, "x " * 200000), (7, "a few words"), (7, "other words here")]
    docs = texts(spark, rows, lang="en", source="s", n_chars=1, score="x", secret="y", ids="z").withColumn("n_chars", F.length("text").cast("long"))
    kept = corpus_pipeline.quality(spark, docs, sf_dir)
    assert kept.columns == list(corpus_pipeline.COLUMNS) and 0 < kept.count() <= len(rows)
    alone = corpus_pipeline.near_duplicates(spark, docs, sf_dir)
    left = sorted(((r.doc_id, r.text) for r in alone.collect()), key=str)
    assert (1, good) in left and left.count((1, good)) == 1 and (2, good.upper()) not in left and (None, good) not in left
    assert {(3, None), (4, ""), (7, "a few words"), (7, "other words here")} <= set(left)
    clean = {r.doc_id: r for r in corpus_pipeline.secrets(spark, docs, sf_dir).collect()}
    assert clean[5].text == secret.replace("0123456789abcdef0123456789abcdef01234567", "[SECRET]") and clean[5].n_chars == len(clean[5].text)
    assert clean[3].text is None and clean[4].text == "" and clean[6].text == rows[7][1]
    pieces = corpus_pipeline.pack(spark, docs, sf_dir)
    assert pieces.agg(F.count_if(F.col("start") == 0)).first()[0] == len(rows)
    for _, stage in corpus_pipeline.STAGES:
        assert stage(spark, docs.limit(0), sf_dir).count() == 0
