"""Models, archives, vectors, licenses and the pipeline."""

import io
import zipfile
import zlib

import numpy as np
import pandas as pd
import pytest

from graphsketch.llm import cap_filters, licenses, quality_model, toxicity, warc
from graphsketch.llm.queries import ORACLE_SQL, QUERIES

from .conftest import prose


def auc(y, s):
    r = pd.Series(s).rank().to_numpy()
    n1 = y.sum()
    return (r[y == 1].sum() - n1 * (n1 + 1) / 2) / (n1 * (len(y) - n1))


# ---- quality classifier ----------------------------------------------------


def test_trees_fit_and_flatten():
    rng = np.random.default_rng(0)
    x = rng.standard_normal((800, 5)).astype(np.float32)
    y = ((x[:, 0] > 0) ^ (x[:, 1] > 0.5)).astype(float)
    trees = quality_model.fit_trees(x, y, trees=30)
    assert auc(y, trees.score(x)) > 0.98

    def walk(row):
        total = trees.base
        for t in range(len(trees.feature)):
            node = 0
            while trees.feature[t, node] >= 0:
                node = 2 * node + 1 + int(row[trees.feature[t, node]] > trees.cut[t, node])
            total += trees.value[t, node]
        return 1 / (1 + np.exp(-total))

    assert np.allclose(trees.score(x[:20]), [walk(r) for r in x[:20]])
    assert np.allclose(quality_model.fit_trees(x[:0], y[:0]).score(x[:3]), 0.5)


def test_quality_classifier_on_held_out_rows(spark):
    sf = "/root/testdata/sf0.1"
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    got = quality_model.classify(docs, labels).toPandas()
    assert len(got) == docs.count()
    held = np.array([zlib.crc32(str(i).encode()) % 4 == 2 for i in got["doc_id"]])
    assert (got["held_out"].to_numpy() == held).all() and got["score"].between(0, 1).all()
    test = got[held].merge(labels.toPandas(), on="doc_id")
    assert auc(test["quality"].to_numpy(), test["score"].to_numpy()) > 0.97
    assert (test["predicted"] == test["quality"]).mean() > 0.95


def test_labels_of_held_out_rows_are_not_used(spark):
    sf = "/root/testdata/sf0.01"
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    flipped = labels.selectExpr("doc_id", "CASE WHEN crc32(CAST(doc_id AS STRING)) % 4 = 2 THEN 1 - quality ELSE quality END AS quality", "CASE WHEN crc32(CAST(doc_id AS STRING)) % 5 = 0 THEN 1 - toxic ELSE toxic END AS toxic")
    for module in (quality_model, toxicity):
        a, b = (module.classify(docs, x).orderBy("doc_id").toPandas() for x in (labels, flipped))
        pd.testing.assert_frame_equal(a, b)


# ---- toxicity --------------------------------------------------------------


def test_label_model_finds_accurate_and_echoing_voters():
    rng = np.random.default_rng(0)
    y = (rng.random(4000) < 0.15).astype(int)
    rates = [(0.6, 0.01), (0.5, 0.01), (0.4, 0.02), (0.3, 0.25)]
    votes = np.stack([rng.random(4000) < np.where(y, a, b) for a, b in rates], axis=1).astype(float)
    votes = np.c_[votes, votes[:, 0], votes[:, 0], votes[:, :3].sum(axis=1) == 0]
    model = toxicity.fit_label_model(votes, np.where(votes[:, :3].any(axis=1), 0.9, 0.02), np.arange(7) < 6)
    assert model.speaks[1, 0] / model.speaks[0, 0] > 5 * model.speaks[1, 3] / model.speaks[0, 3]
    assert model.weight[4] < model.weight[1] <= 1
    assert auc(y, model.posterior(votes)) > 0.85


def test_toxicity_on_held_out_rows(spark):
    sf = "/root/testdata/sf0.1"
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    got = toxicity.classify(docs, labels).toPandas()
    assert len(got) == docs.count() and got["score"].between(0, 1).all()
    test = got[got["held_out"]].merge(labels.toPandas(), on="doc_id")
    assert (np.array([zlib.crc32(str(i).encode()) % 5 == 0 for i in got["doc_id"]]) == got["held_out"].to_numpy()).all()
    assert auc(test["toxic"].to_numpy(), test["score"].to_numpy()) > 0.95
    assert (test["predicted"] == test["toxic"]).mean() > 0.95


def test_samples_stay_within_their_bound_when_ids_repeat(spark, documents):
    docs = documents([(i % 7, prose(i, 30)) for i in range(60)])
    labels = spark.createDataFrame([(i, i % 2, i % 2) for i in range(7)] * 2, "doc_id long, quality int, toxic int")
    plain = docs.select("doc_id", "text")
    got = toxicity.sampled_texts(plain, labels, "toxic", 4, 0).collect()
    assert len(got) == len({r["doc_id"] for r in got}) <= 4
    assert sorted(got) == sorted(toxicity.sampled_texts(plain.repartition(5), labels, "toxic", 4, 0).collect())
    for module in (quality_model, toxicity):
        assert module.classify(docs, labels).count() == 60


def test_all_strong_terms_vote():
    ones = {f"term{chr(97 + i // 26)}{chr(97 + i % 26)}x": 40 for i in range(300)}
    chosen = toxicity.choose_terms(ones, {}, 400, 4000)
    assert len({t[:3] for t in ones}) == 1 and len(chosen.columns) == 300
    varied = {f"{chr(97 + i % 26)}{chr(97 + i // 26)}qterm": 40 for i in range(300)}
    chosen = toxicity.choose_terms(varied, {}, 400, 4000)
    assert len(chosen.place) == 300 and len(set(chosen.place.values())) > toxicity.SINGLE_VOTERS


def test_classifiers_survive_awkward_rows(spark, documents, awkward):
    labels = spark.createDataFrame([(i, int(i % 2), int(i % 2)) for i in range(1, 10)] + [(None, 1, 1), (1, None, None)], "doc_id long, quality int, toxic int")
    for module in (quality_model, toxicity):
        got = module.classify(documents(awkward, clashes=True), labels).toPandas()
        assert len(got) == len(awkward) and got["score"].between(0, 1).all() and got["predicted"].isin([0, 1]).all()
        assert module.classify(documents([]), labels).count() == 0
        assert module.classify(documents(awkward), labels.limit(0)).count() == len(awkward)


# ---- archives --------------------------------------------------------------


@pytest.mark.parametrize("wide", [False, True])
def test_zip_directories(wide):
    raw = io.BytesIO()
    with zipfile.ZipFile(raw, "w", zipfile.ZIP_STORED) as z:
        with z.open(zipfile.ZipInfo("a/b.bin"), "w", force_zip64=wide) as f:
            f.write(b"hello")
        z.writestr("index", "x y")
        z.comment = b"note"
    members = warc.central_directory(raw, raw.getbuffer().nbytes)
    assert set(members) == {"a/b.bin", "index"} and members["a/b.bin"].size == 5
    at = warc.stored_at(raw, members["a/b.bin"])
    assert raw.getvalue()[at : at + 5] == b"hello"


def test_zip64_end_record_and_extra_field():
    """A directory whose counts and offsets only stand in the 64-bit records."""
    import struct

    name, data = b"m", b"abc"
    local = b"PK\x03\x04" + struct.pack("<HHHHHIIIHH", 45, 0, 0, 0, 0, zlib.crc32(data), 3, 3, 1, 0) + name + data
    extra = struct.pack("<HHQQQ", 1, 24, 3, 3, 0)
    central = b"PK\x01\x02" + struct.pack("<HHHHHHIIIHHHHHII", 45, 45, 0, 0, 0, 0, zlib.crc32(data), 0xFFFFFFFF, 0xFFFFFFFF, 1, len(extra), 0, 0, 0, 0, 0xFFFFFFFF) + name + extra
    at = len(local)
    end64 = b"PK\x06\x06" + struct.pack("<QHHIIQQQQ", 44, 45, 45, 0, 0, 1, 1, len(central), at)
    locator = b"PK\x06\x07" + struct.pack("<IQI", 0, at + len(central), 1)
    end = b"PK\x05\x06" + struct.pack("<HHHHIIH", 0, 0, 0xFFFF, 0xFFFF, 0xFFFFFFFF, 0xFFFFFFFF, 0)
    raw = io.BytesIO(local + central + end64 + locator + end)
    members = warc.central_directory(raw, len(raw.getvalue()))
    assert members["m"].header_at == 0 and members["m"].size == 3
    assert raw.getvalue()[warc.stored_at(raw, members["m"]) :][:3] == data


def test_compressed_members_are_refused():
    raw = io.BytesIO()
    with zipfile.ZipFile(raw, "w", zipfile.ZIP_DEFLATED) as z:
        z.writestr("a", "b" * 100)
    with pytest.raises(ValueError, match="compressed"):
        warc.stored_at(raw, warc.central_directory(raw, len(raw.getvalue()))["a"])
    with pytest.raises(ValueError, match="not a ZIP"):
        warc.central_directory(io.BytesIO(b"x" * 50), 50)


def test_archives_round_trip(spark):
    big, odd = "<p>" + "z" * 200, "é\r\n\r\nWARC/1.1\r\n" + "y" * 120
    rows = [(5, "http://a/", big), (3, "http://b/", big), (9, None, big), (1, "u\nv", "small"), (2, "u", "small"), (4, "", None), (6, "x", odd), (None, "x", big), (None, "y", "lone" * 50), (7, "x", ""), (7, "x", "")]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string")
    got = warc.round_trip(pages).toPandas()
    assert len(got) == len(rows)
    by = {r.page_id: r for r in got.itertuples() if not pd.isna(r.page_id)}
    assert by[3].record_type == "response" and by[5].record_type == by[9].record_type == "revisit" and by[5].refers_to == 3
    assert by[1].record_type == by[2].record_type == by[4].record_type == "response" and by[4].payload_bytes == 0
    assert by[6].payload == odd.encode() and by[3].payload == big.encode() and by[5].payload_bytes == len(big)
    assert warc.round_trip(pages.limit(0)).count() == 0


def test_archives_ignore_further_columns_and_take_long_pages(spark):
    long = "<p>" + "é" * 3_000_000
    rows = [(1, "u", long), (2, "u", long), (2, "u", long), (3, None, None)]
    pages = spark.createDataFrame([(*r, "taken", "taken", "taken") for r in rows], "page_id long, url string, html string, digest string, payload string, first string")
    got = sorted((r["page_id"], r["record_type"], r["refers_to"], r["payload_bytes"]) for r in warc.round_trip(pages).collect())
    size = len(long.encode())
    assert [g[:2] + g[3:] for g in got] == [(1, "response", size), (2, "revisit", size), (2, "revisit", size), (3, "response", 0)] and got[1][2] == 1


# ---- vectors ---------------------------------------------------------------


def brute_links(rows, threshold=0.9):
    ids = sorted({r[0] for r in rows if r[0] is not None})
    vectors = {i: np.array(v, float) for i, v in rows if i is not None and v is not None and len(v) and all(c is not None and np.isfinite(c) for c in v) and any(v)}
    links = {i: {j for j in vectors if j != i and i in vectors and len(vectors[i]) == len(vectors[j]) and vectors[i] @ vectors[j] / np.linalg.norm(vectors[i]) / np.linalg.norm(vectors[j]) >= threshold} for i in ids}
    component = {}
    for i in ids:
        seen, todo = {i}, [i]
        while todo:
            for j in links[todo.pop()] - seen:
                seen.add(j)
                todo.append(j)
        component[i] = min(seen)
    return {i: (len(links[i]), component[i]) for i in ids}


@pytest.mark.parametrize("part_rows", [4096, 7])
def test_cap_filters_against_brute_force(spark, part_rows):
    rng = np.random.default_rng(0)
    centres = rng.standard_normal((40, 16))
    rows = [(i, [float(np.float32(x)) for x in centres[i % 40] + 0.35 * rng.standard_normal(16)]) for i in range(400)]
    rows += [(500 + i, rows[0][1]) for i in range(20)] + [(600, [2 * x for x in rows[0][1]])]
    rows += [(700, None), (701, []), (702, [0.0] * 16), (703, [1.0] * 15 + [None]), (704, [float("nan")] * 16), (705, [float("inf")] * 16), (706, [1.0, 2.0]), (707, [1.0, 2.0]), (0, rows[0][1]), (None, rows[0][1])]
    df = spark.createDataFrame([(i, v, "taken") for i, v in rows], "vec_id long, embedding array<double>, links string").withColumnRenamed("links", "id")
    got = cap_filters.near_duplicates(df, part_rows=part_rows).collect()
    assert len(got) == len(rows)
    want = brute_links(rows)
    for r in got:
        if r["vec_id"] is None:
            assert (r["n_links"], r["component_id"], r["kept"]) == (0, None, False)
        else:
            assert (r["n_links"], r["component_id"]) == want[r["vec_id"]], r
            assert r["kept"] == (r["vec_id"] == r["component_id"])
    assert cap_filters.near_duplicates(df.limit(0)).count() == 0


def pairs_apart(rng, n, dim, cosine):
    """``n`` pairs of unit vectors at one cosine."""
    a, b = rng.standard_normal((2, n, dim))
    a /= np.linalg.norm(a, axis=1, keepdims=True)
    b -= (a * b).sum(axis=1, keepdims=True) * a
    b /= np.linalg.norm(b, axis=1, keepdims=True)
    return a, cosine * a + np.sqrt(1 - cosine * cosine) * b


@pytest.mark.parametrize("n", [80_000, 1_000_000])
@pytest.mark.parametrize("cosine", [0.9, 0.92])
def test_pairs_at_the_threshold_share_a_filter_at_any_size(n, cosine):
    a, b = pairs_apart(np.random.default_rng(7), 600, 64, cosine)
    plan = cap_filters.plan_filters(n, 64)
    assert 0 < plan.height < 1 and cap_filters.cap_share(plan.height, 64) < 0.05
    codes = cap_filters.ProductCodes(64, plan)
    shared = np.zeros(len(a), bool)
    for lo in range(0, len(a), 200):
        (r, f), (s, g) = codes.listed(a[lo : lo + 200]), codes.listed(b[lo : lo + 200])
        shared[lo + np.unique(np.intersect1d(r << 40 | f, s << 40 | g) >> 40)] = True
    assert shared.all()


def test_cap_shares_are_those_of_the_sphere():
    assert np.isclose(cap_filters.cap_share(0.5, 3), 0.25, atol=1e-6)  # on the common sphere, height is uniform
    assert np.isclose(cap_filters.cap_share(np.cos(0.3), 2), 0.3 / np.pi, atol=1e-6)
    assert np.isclose(cap_filters.cap_share(cap_filters.cap_height(1e-5, 64), 64), 1e-5, rtol=1e-3)


@pytest.mark.parametrize("dim", [1, 2, 3, 5])
def test_few_dimensions_lose_no_link(spark, dim):
    rng = np.random.default_rng(dim)
    x = rng.standard_normal((4500, dim))
    if dim > 1:
        a, b = pairs_apart(rng, 100, dim, 0.905)
        x = np.concatenate([x, a, b])
    unit = x / np.linalg.norm(x, axis=1, keepdims=True)
    want = (unit @ unit.T >= 0.9).sum(axis=1) - 1
    df = spark.createDataFrame([(i, v) for i, v in enumerate(x.tolist())], "vec_id long, embedding array<double>")
    got = {r["vec_id"]: r["n_links"] for r in cap_filters.near_duplicates(df, part_rows=1000).collect()}
    assert [got[i] for i in range(len(x))] == want.tolist()


def test_filters_count_every_link_of_planted_pairs(spark):
    """Through Spark with filters, not the comparison of all."""
    rng = np.random.default_rng(11)
    a, b = pairs_apart(rng, 1500, 32, 0.902)
    x = np.concatenate([a, b, rng.standard_normal((3000, 32))])
    unit = x / np.linalg.norm(x, axis=1, keepdims=True)
    want = (unit @ unit.T >= 0.9).sum(axis=1) - 1
    df = spark.createDataFrame([(i, v) for i, v in enumerate(x.tolist())], "vec_id long, embedding array<double>")
    plan = cap_filters.plan_filters(80_000, 32)
    assert plan is not None
    rows = df.selectExpr("vec_id AS id", "1L AS copies", "embedding AS x")
    links = cap_filters.filter_links(rows, {32: plan}, 0.9, 100).groupBy("id").sum("links").collect()
    got = {r[0]: r[1] for r in links}
    assert [got.get(i, 0) for i in range(len(x))] == want.tolist()


def test_sketch_limit_is_the_tail_of_the_binomial():
    limit = cap_filters.sketch_limit(0.9)
    rng = np.random.default_rng(5)
    draws = rng.binomial(cap_filters.SKETCH_BITS, np.arccos(0.9) / np.pi, 2_000_000)
    assert (draws > limit).mean() < 1e-5 < (draws > limit - 14).mean() and limit < cap_filters.SKETCH_BITS // 3
    assert cap_filters.sketch_limit(1.0) == 0


def test_an_id_with_two_vectors(spark):
    """Rows that share an id but not a vector are vectors of their own."""
    rows = [(1, [1.0, 0.0, 0.0]), (1, [0.0, 1.0, 0.0]), (2, [1.0, 0.01, 0.0]), (3, [0.0, 1.0, 0.01]), (4, [0.0, 0.0, 1.0]), (4, [0.0, 0.01, 1.0]), (4, [0.0, 0.01, 1.0])]
    got = cap_filters.near_duplicates(spark.createDataFrame(rows, "vec_id long, embedding array<double>")).collect()
    assert sorted((r["vec_id"], r["n_links"], r["component_id"], r["kept"]) for r in got) == sorted([(1, 1, 1, True), (1, 1, 1, True), (2, 1, 1, False), (3, 1, 1, False), (4, 1, 4, True), (4, 1, 4, True), (4, 1, 4, True)])


def test_listing_equals_a_look_at_every_direction():
    plan = cap_filters.Plan(0.45, 9)
    codes = cap_filters.ProductCodes(16, plan)
    x = np.random.default_rng(1).standard_normal((30, 16))
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    row, code = codes.listed(x)
    want = set()
    for number, (turn, words) in enumerate(codes.codes):
        for a in range(9):
            for b in range(9):
                direction = np.zeros(16)
                direction[words[0][0]], direction[words[1][0]] = words[0][1][a], words[1][1][b]
                for i in np.flatnonzero((x @ turn) @ (direction / np.sqrt(2)) >= 0.45):
                    want.add((int(i), (number * 9 + a) * 9 + b))
    assert set(zip(row.tolist(), code.tolist(), strict=True)) == want


# ---- licenses --------------------------------------------------------------


def test_templates_and_variants():
    for name, texts in licenses.TEMPLATES.items():
        for text in texts:
            assert licenses.best_template(text)[0] == name
    assert licenses.scan_text("A story.\nThis file is licensed under the Apache License, Version 2.0\nmore.", False)[0] == "Apache-2.0"
    assert licenses.scan_text("He had a licence to drive and he loved the open road in June.", False)[0] is None
    assert licenses.scan_text(None, True)[0] is None and licenses.scan_text("", False)[0] is None


def test_inheritance_takes_the_nearest_directory(spark):
    mit, apache = licenses.TEMPLATES["MIT"][3], licenses.TEMPLATES["Apache-2.0"][3]
    rows = [("LICENSE", mit), ("a/b/LICENSE.txt", apache), ("a/x.py", "x = 1"), ("a/b/c/y.py", "y = 2"), ("a/b/z.py", "# SPDX-License-Identifier: ISC\nz"), ("w.py", None), (None, "text"), ("a/bc/LICENSE-none", "hello world")]
    files = spark.createDataFrame([(p, t, "taken", "taken") for p, t in rows], "path string, text string, license string, passage string")
    got = {r["path"]: (r["license"], r["license_from"]) for r in licenses.license_scan(files).collect()}
    assert got["a/x.py"] == ("MIT", "LICENSE") and got["w.py"] == ("MIT", "LICENSE")
    assert got["a/b/c/y.py"] == ("Apache-2.0", "a/b/LICENSE.txt") and got["a/b/z.py"] == ("ISC", "a/b/z.py")
    assert got[None] == (None, None) and got["a/bc/LICENSE-none"] == ("MIT", "LICENSE")
    assert licenses.license_scan(files.limit(0)).count() == 0


def test_passages_left_out_could_not_reach_the_cosine():
    """The bound against a comparison of every passage, on texts of template words, template parts and prose."""
    import random

    rng = random.Random(3)
    vocabulary = sorted({t.decode() for ts in licenses.TEMPLATES.values() for x in ts for t in licenses.terms(x)})
    templates = [x for ts in licenses.TEMPLATES.values() for x in ts]
    found = 0
    for _ in range(300):
        lines = []
        for _ in range(rng.randint(1, 8)):
            whole = rng.choice(templates).split()
            cut = whole[: rng.randint(1, len(whole))]
            lines.append(rng.choice([" ".join(cut), " ".join(rng.choices(vocabulary, k=rng.randint(1, 20))), prose(rng.random(), 12, 12), "", " ".join(rng.sample(whole, len(whole)))]))
        text = "\n".join(lines)
        for file in (False, True):
            got = licenses.scan_text(text, file)
            assert got == licenses.scan_text(text, file, gate=False)
            found += got[0] is not None
    assert 100 < found < 600


def test_license_scan_awkward(spark, documents, awkward):
    notice = "Some words here.\nReleased under the MIT License."
    rows = [*awkward, (64 * 3 + 1, notice, "a"), (64 * 3 + 4, notice, "a"), (64 * 3 + 5, "plain words", "a"), (64 * 3 + 5, "plain words", "a"), (70_000, prose(5, 40_000) + "\nReleased under the MIT License.", "a"), (None, notice, None)]
    docs = documents(rows, clashes=True)
    got = licenses.license_scan(licenses.document_paths(docs), texts=False).collect()
    assert len(got) == len(rows)
    by = {}
    for r in got:
        by.setdefault(r["doc_id"], []).append(r)
    # the file on the outer shelf speaks for the documents of all its inner shelves; the first by name where there are two
    assert {(r["license"], r["license_from"]) for r in by[64 * 3 + 5]} == {("MIT", "a/en/0/LICENSE-193.txt")} and len(by[64 * 3 + 5]) == 2
    assert by[70_000][0]["own_license"] == "MIT" and by[70_000][0]["path"] == "a/en/68/1093/70000.txt"
    assert {r["license_from"] for r in by[None] if r["own_license"]} == {"unknown/en/none/none/LICENSE-none.txt"}


# ---- queries and pipeline --------------------------------------------------


def test_pipeline_on_a_small_corpus(spark, sf, documents, awkward):
    import corpus_pipeline

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    kept = docs
    for name, stage in corpus_pipeline.STAGES[:-1]:
        new = stage(spark, kept, sf).persist()
        assert new.columns == docs.columns and new.schema == kept.schema, name
        kept = new
    pieces = corpus_pipeline.STAGES[-1][1](spark, kept, sf)
    assert pieces.count() > 0 and corpus_pipeline.run(spark, sf).count() == pieces.count()
    for rows in (awkward, []):
        kept = documents(rows)
        for _, stage in corpus_pipeline.STAGES:
            kept = stage(spark, kept, sf)
        kept.count()


def test_clean_documents_pass_the_filters(spark, documents):
    import corpus_pipeline

    rows = [(i, prose(i, 150)) for i in range(20)]
    kept = documents(rows)
    for _, stage in corpus_pipeline.STAGES[:3]:
        kept = stage(spark, kept, "")
    assert {r["doc_id"]: r["text"] for r in kept.collect()} == dict(rows)


def test_registered_queries(spark, sf):
    assert {n.split("_")[0] for n in QUERIES} == {f"op{i}" for i in range(1, 11)}
    duckdb = pytest.importorskip("duckdb")
    con = duckdb.connect()
    for t in ("pages", "documents", "embeddings"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    for name, text in ORACLE_SQL.items():
        a, b = QUERIES[name](spark, sf).toPandas(), con.execute(text).fetchdf()
        cols = sorted(a.columns)
        assert cols == sorted(b.columns)
        left, right = (df[cols].astype(object).where(df[cols].notna(), None).astype(str).map(lambda v: v.removesuffix(".0")).sort_values(cols).reset_index(drop=True) for df in (a, b))
        pd.testing.assert_frame_equal(left, right)
