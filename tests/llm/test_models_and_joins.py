"""Joins, search, scans and the quality field against brute force, held-out labels and planted cases."""

import random
import re

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from pathforest.llm import license_scan, line_quality, onebit_search, queries, secret_scan, shingle_join, shingles, vector_dedup


def texts(spark, rows, **extra):
    df = spark.createDataFrame(rows, "doc_id bigint, text string").repartition(3)
    for k, v in extra.items():
        df = df.withColumn(k, F.lit(v))
    return df


def brute_components(rows):
    blank = re.compile(r"[\x20\x09-\x0D]+")
    low = str.maketrans({chr(c): chr(c + 32) for c in range(65, 91)})
    sets = {}
    for i, t in rows:
        w = [x for x in blank.split((t or "").translate(low)) if x]
        sets[i] = {tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))} if w else set()
    label = {i: i for i in sets}
    ids = sorted(sets)
    for a in ids:
        for b in ids:
            both = len(sets[a] & sets[b])
            if a < b and both and 100 * both >= 75 * (len(sets[a]) + len(sets[b]) - both):
                old, new = sorted((label[a], label[b]))[::-1]
                label = {i: new if v == old else v for i, v in label.items()}
    return {i: (len(sets[i]), label[i]) for i in sets}


def test_shingle_components_equal_brute_force(spark):
    rng = random.Random(3)
    vocabulary = [f"w{i}" for i in range(400)]
    rows = [(0, None), (1, ""), (2, " \t\n"), (3, "a b c"), (4, "A  b\tC"), (5, "a b c d")]
    for base in range(12):
        words = [rng.choice(vocabulary) for _ in range(rng.choice((6, 20, 60, 200)))]
        for _ in range(rng.choice((1, 4, 9))):
            changed = list(words)
            for _ in range(rng.choice((0, 0, 1, 2))):
                changed[rng.randrange(len(changed))] = rng.choice(vocabulary)
            rows.append((len(rows), " ".join(changed)))
    rows.append((len(rows), " ".join(rng.choice(vocabulary) for _ in range(30000))))
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in shingle_join.shingle_components(texts(spark, rows, n=1, id="x", key=2)).collect()}
    assert got == brute_components(rows)
    kept = {r.doc_id for r in shingle_join.keep_one(texts(spark, rows)).collect()}
    assert kept == {i for i, (_, c) in got.items() if i == c}
    assert shingle_join.shingle_components(texts(spark, [])).count() == 0


def test_one_row_stays_of_repeated_and_missing_ids(spark):
    first, second, third = "a b c d e f", "g h i j k l", "m n o p q r"
    rows = [(1, first), (1, first), (1, second), (2, first), (3, third), (None, third), (None, "s t u v w"), (None, "s t u v w"), (None, None), (None, ""), (4, ""), (4, ""), (5, "x y z")]
    got = sorted(((r.doc_id, r.text) for r in shingle_join.keep_one(texts(spark, rows)).collect()), key=str)
    assert got == sorted([(1, first), (1, second), (3, third), (None, "s t u v w"), (None, None), (None, ""), (4, ""), (5, "x y z")], key=str)


def test_shingle_sets_do_not_depend_on_the_batch():
    rng = random.Random(1)
    many = [" ".join(rng.choice("abcdefg") * rng.randint(1, 3) for _ in range(rng.randint(0, 50))) for _ in range(200)]
    alone = [next(shingles.shingle_sets([t])) for t in many]
    assert all(np.array_equal(a, b) for a, b in zip(alone, shingles.shingle_sets(many), strict=True))


@pytest.mark.parametrize(("per_cell", "block"), [(4096, 1024), (20, 8)])
def test_vector_links_equal_brute_force(spark, per_cell, block):
    rng = np.random.default_rng(2)
    centres = rng.standard_normal((12, 8))
    x = [list(map(float, c + rng.normal(0, s, 8))) for c in centres for s in (0.05, 0.1, 0.2, 0.3) for _ in range(5)]
    x += [x[0], x[0], [0.0] * 8, None, [float("nan")] * 8, [None] + [1.0] * 7]
    df = spark.createDataFrame([(i, v, 0) for i, v in enumerate(x)], "vec_id bigint, embedding array<float>, unit int")
    got = {r.vec_id: (r.n_links, r.component_id, r.kept) for r in vector_dedup.near_duplicates(df, per_cell=per_cell, block=block).collect()}
    good = [i for i, v in enumerate(x) if v and None not in v and np.isfinite(v).all() and any(v)]
    m = np.array([np.float32(x[i]) for i in good]).astype(float)
    near = (m @ m.T) / np.outer(np.linalg.norm(m, axis=1), np.linalg.norm(m, axis=1)) >= 0.95
    np.fill_diagonal(near, False)
    label = np.arange(len(good))
    for _ in good:
        label = np.minimum(label, np.where(near, label[None], len(good)).min(axis=1))
    want = {i: (0, i, True) for i in range(len(x))}
    want |= {g: (int(near[k].sum()), good[label[k]], good[label[k]] == g) for k, g in enumerate(good)}
    assert got == want
    assert vector_dedup.near_duplicates(df.limit(0)).count() == 0


def test_search_recall_and_scores(spark, sf_dir):
    rows = {r.vec_id: np.array(r.embedding, np.float64) for r in spark.read.parquet(f"{sf_dir}/embeddings.parquet").collect()}
    ids = np.array(sorted(rows))
    m = np.array([rows[i] for i in ids])
    hits = total = 0
    got = {}
    for r in queries.op8_onebit_search(spark, sf_dir).collect():
        got.setdefault(r.query_id, []).append(r)
    assert set(got) == {int(i) for i in ids if i % 20 == 0}
    for q, found in got.items():
        found.sort(key=lambda r: r.rank)
        score = m @ rows[q]
        order = [int(ids[i]) for i in np.lexsort((ids, -score)) if ids[i] != q][:20]
        hits += len(set(order) & {r.vec_id for r in found})
        total += 20
        assert [r.rank for r in found] == list(range(1, 21))
        assert all(abs(r.score - rows[q] @ rows[r.vec_id]) < 1e-12 for r in found)
        assert [(-r.score, r.vec_id) for r in found] == sorted((-r.score, r.vec_id) for r in found)
    assert hits / total >= 0.98
    odd = spark.createDataFrame([(0, [1.0, 0.0]), (1, [0.5, 0.5]), (2, None), (3, [0.0, 0.0]), (20, [1.0, 1.0])], "vec_id bigint, embedding array<float>")
    small = onebit_search.search(odd, F.col("id") % 20 == 0).orderBy("query_id", "rank").collect()
    assert [(r.query_id, r.vec_id) for r in small] == [(0, 20), (0, 1), (20, 0), (20, 1)]
    assert onebit_search.search(odd.limit(0), F.col("id") % 20 == 0).count() == 0


def test_quality_on_held_out_labels(spark, sf_dir):
    sf_dir = sf_dir.replace("0.001", "0.01")
    labels = {r.doc_id: r.quality for r in spark.read.parquet(f"{sf_dir}/labels.parquet").collect()}
    rows = queries.op7_line_quality(spark, sf_dir).collect()
    held = [(r.predicted, labels[r.doc_id]) for r in rows if r.held_out and r.doc_id in labels]
    assert len(held) > 40 and np.mean([a == b for a, b in held]) >= 0.97
    field = queries.learn_quality(spark, sf_dir)
    odd = texts(spark, [(1, None), (2, ""), (3, "\n\n"), (4, "x" * 300000), (5, "x" * 300000)], score="s")
    scored = {r.doc_id: r.score for r in line_quality.score_documents(odd, field).collect()}
    assert all(0 <= s <= 1 for s in scored.values()) and scored[1] == scored[2] and scored[4] == scored[5]
    assert line_quality.score_documents(odd.limit(0), field).count() == 0


def test_secrets_and_what_only_looks_like_them(spark):
    key = "0123456789abcdef0123456789abcdef01234567"
    rows = [
        (1, f'x token = "{key}" y'), (2, f"commit {key} fixed"), (3, "Donaudampfschifffahrtsgesellschaft und mehr"), (4, None), (5, ""),
        (6, f'a token = "{key}"### and again token = "{key}"'), (7, "/usr/share/python/packages/main.py"),
    ]
    docs = texts(spark, rows, secret="s", f="t")
    found = {r.doc_id: r for r in secret_scan.find_secrets(docs).collect()}
    assert set(found) == {1, 6} and found[6].occurrences == 2 and found[1].start == rows[0][1].index(key)
    clean = {r.doc_id: r.text for r in secret_scan.redact(docs).collect()}
    assert key not in clean[1] + clean[6] and clean[2] == rows[1][1] and clean[4] is None and clean[5] == ""
    assert secret_scan.find_secrets(docs.limit(0)).count() == 0
    x, y = secret_scan.training_features(spark, secret_scan.labelled_findings(400, seed=99))
    forest = secret_scan.default_forest(spark)
    votes = np.array([np.mean([t.predict(r) for t in forest]) for r in x])
    assert ((votes >= 0.5) == y).mean() > 0.97


def test_short_and_punctuated_secrets(spark):
    planted = {
        1: ('password = "{}" here', "Tr0ub4dor3"), 2: ("db_passwd={} x", "kX9!mQ2$vL"), 3: ("secret: '{}', next", "a8%Zq@41kd"), 4: ('{{"password":"{}","user":"me"}}', "Hund7Katze9"),
        5: ("the password is {} since", "Zr4!tub8Wq"), 6: ("export API_KEY='{}'", "q7Rm#2xV9p"),
    }
    rows = [(i, "lorem ipsum " + frame.format(s) + " dolor") for i, (frame, s) in planted.items()]
    plain = [
        'password = "none" here', "password: str", "the secret garden is open", "access at 12:30 only", "Note: this is all", "width=100 height: 20px",
        "key = value", "token = get_token()", "author Miller wrote: hello", "secret = ${SECRET}", "the key is missing", "",
    ]
    rows += [(100 + i, text) for i, text in enumerate(plain)] + [(200, None)]
    docs = texts(spark, rows)
    found = {(r.doc_id, r.secret) for r in secret_scan.find_secrets(docs).collect()}
    assert found == {(i, s) for i, (_, s) in planted.items()}
    clean = {r.doc_id: r.text for r in secret_scan.redact(docs).collect()}
    assert all(clean[i] == text if i >= 100 else clean[i] == text.replace(planted[i][1], "[SECRET]") for i, text in rows)


def test_every_notice_is_found_wherever_it_stands(spark):
    rng = random.Random(4)
    filler = lambda n: " ".join(rng.choice("lorem ipsum dolor sit amet the of and".split()) for _ in range(n))
    rows = [(i * 10 + k, f"{filler(k * 7 + i)} {text.upper() if k == 1 else text}{'!!' if k == 2 else ''} {filler(9)}") for i, (_, text) in enumerate(license_scan.NOTICES) for k in range(3)]
    rows += [(990, filler(500)), (991, None), (992, ""), (993, "license the license of the license")]
    found = {(r.doc_id, r.template_id) for r in license_scan.scan_licenses(texts(spark, rows, license="x")).where("containment = 1").collect()}
    assert found >= {(i * 10 + k, i) for i in range(len(license_scan.NOTICES)) for k in range(3)}
    assert not {d for d, _ in found} & {990, 991, 992, 993}
    assert license_scan.scan_licenses(texts(spark, [])).count() == 0


def test_notices_of_fewer_than_five_words(spark):
    notices = (("a", "All rights reserved."), ("b", "MIT"), ("c", "CC BY NC ND"), ("d", "MIT license"))
    lorem = "lorem ipsum dolor sit amet"
    rows = [
        (i * 100 + k, " ".join([*(lorem.split() * 9)[:k], text, *lorem.split()] if k else [text]))
        for i, (_, text) in enumerate(notices) for k in (0, 3, 11, 29)
    ]
    rows += [(900, "rights reserved all of them"), (901, "all the rights are reserved"), (902, "mitten licenses"), (903, "so so so so so all rights reserved")]
    got = {(r.doc_id, r.template_id): r for r in license_scan.scan_licenses(texts(spark, rows), notices).collect()}
    planted = {(i * 100 + k, i) for i in range(len(notices)) for k in (0, 3, 11, 29)}
    assert set(got) == planted | {(300 + k, 1) for k in (0, 3, 11, 29)} | {(903, 0)}
    assert all(got[d, i].first_word == d % 100 and got[d, i].containment == 1 for d, i in planted) and got[903, 0].first_word == 5


def test_native_plans(spark, sf_dir):
    for query in (queries.op4_shard_bytes, queries.op5_secret_scan, queries.op10_license_scan):
        plan = query(spark, sf_dir)._jdf.queryExecution().executedPlan().toString()
        assert not re.search("Python|Pandas|Arrow", plan)


def test_pipeline_stages(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    kept = corpus_pipeline.quality(spark, docs, sf_dir)
    assert kept.columns == docs.columns and 0 < kept.count() < docs.count()
    alone = corpus_pipeline.near_duplicates(spark, kept, sf_dir)
    assert set(shingle_join.shingle_components(alone).select("component_id", "doc_id").where("doc_id != component_id").collect()) == set()
    clean = corpus_pipeline.secrets(spark, alone, sf_dir)
    assert clean.count() == alone.count() and not clean.where(F.col("text").rlike("[0-9a-f]{40}")).count()
    packed = corpus_pipeline.pack(spark, clean, sf_dir)
    assert packed.select("doc_id").distinct().count() == clean.count()
