"""The training-data operators against plain Python, with nulls, empty and long texts, ties, repeated rows and empty tables."""

import base64
import hashlib
import io
import math
import random
import re
import struct
import zipfile
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
import regex
from pyspark.sql import functions as F

from pathlake.llm import bpe, exact_dedup, fingerprints, jaccard_join, licenses, line_dedup, mixing, secrets, toxicity, warc
from pathlake.llm.components import components, least_reached

DOCS = "doc_id long, text string, lang string, source string, n_chars long, count int, h string, copies long"
LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
SPACE = " \t\n\x0b\x0c\r"


def documents(spark, texts, sources=None):
    """Documents with columns whose names clash with inner ones."""
    rows = [(i, t, "en", (sources or ["src0"])[k % len(sources or [1])], None if t is None else len(t), 7, "h", 9) for k, (i, t) in enumerate(texts)]
    return spark.createDataFrame(rows, DOCS)


ODD = [(1, None), (2, ""), (3, "  \n\t"), (4, "A b C d E f"), (4, "A b C d E f"), (5, "a B c D e F"), (None, "a b c d e f"), (7, "é" * 3 + " x"), (8, "É" * 3 + " x"), (9, "word " * 30_000), (10, "word " * 30_000)]


@pytest.fixture(params=["odd", "empty"])
def odd(request, spark):
    return documents(spark, ODD if request.param == "odd" else [])


def low(t):
    return (t or "").translate(LOWER)


def test_exact_duplicates(spark, odd):
    got = exact_dedup.exact_duplicates(odd, prefix_chars=4, bits=6).collect()
    assert sorted(map(str, got)) == sorted(map(str, exact_dedup.exact_duplicates(odd).collect()))
    assert [exact_dedup.slot_bits(n) for n in (0, 10_000, 10**6, 10**12)] == [16, 18, 24, 30]
    texts = [(r["doc_id"], low(r["text"])) for r in odd.collect()]
    groups = defaultdict(list)
    for i, t in texts:
        groups[t].append(i)
    best = {t: max((i for i in ids if i is not None), default=None) for t, ids in groups.items()}
    wanted = sorted(((i, best[t], len(groups[t]), i == best[t]) for i, t in texts), key=str)
    assert sorted(((r["doc_id"], r["keep_id"], r["group_size"], r["kept"]) for r in got), key=str) == wanted


def test_line_dedup(spark):
    texts = [(i, "Common LINE \nown %d\n\n common line\t\nlast" % i) for i in range(12)] + [(20, None), (21, ""), (22, "common line"), (22, "common line"), (None, "own 1\nlast")]
    got = line_dedup.drop_frequent_lines(documents(spark, texts), min_docs=10, batches=3, fanout=2).collect()
    by_id = {r["doc_id"]: r for r in got}
    assert len(got) == len(texts) and (by_id[0]["text"], by_id[0]["n_lines"], by_id[0]["n_dropped"]) == ("own 0\n", 5, 3)
    assert by_id[20]["text"] == "" and by_id[20]["n_lines"] == 1 and by_id[22]["n_dropped"] == 1 and by_id[None]["text"] == "own 1"
    assert by_id[3]["count"] == 7 and by_id[3]["copies"] == 9
    assert line_dedup.drop_frequent_lines(documents(spark, [])).count() == 0


def test_line_runs_are_levelled(spark):
    runs = line_dedup.LineRuns(spark, fanout=2)
    for b in range(5):
        fresh = line_dedup.line_hashes(documents(spark, [(b, f"same\nline {b}")]))
        assert runs.unseen(fresh).count() == (2 if b == 0 else 1)
        runs.add(fresh)
    assert {level: len(p) for level, p in runs.levels.items() if p} == {0: 1, 2: 1}
    assert sorted(r["n_docs"] for r in runs.merged().collect()) == [1] * 5 + [5]
    assert runs.lines().count() == runs.lines().distinct().count() == 6


def test_secrets(spark):
    key = hashlib.sha1(b"x").hexdigest()
    texts = [(1, f'set token = "{key}" now'), (2, f"commit {key} of the repository"), (3, "see entionertheandtion99 there"), (4, None), (5, ""), (6, "12345678 short"), (7, "pad " * 50_000 + f"api_key : {key[:32]} end")]
    found = {(r["doc_id"], r["value"]): r for r in secrets.scan_secrets(documents(spark, texts)).collect()}
    assert found[1, key]["secret"] and found[7, key[:32]]["secret"] and found[7, key[:32]]["word"] == 50_002
    assert not found[2, key]["secret"] and not found[3, "entionertheandtion99"]["secret"]
    assert {i for i, _ in found} == {1, 2, 3, 7} and all(0 <= r["score"] <= 1 for r in found.values())
    assert secrets.scan_secrets(documents(spark, [])).count() == 0
    one_label = secrets.labelled_findings(spark, 60).where("label = 1")
    assert secrets.train_forest(one_label) == "1.0D"


def test_secrets_long_short_and_named(spark):
    b64 = lambda n: base64.b64encode(b"".join(hashlib.sha256(b"%d" % k).digest() for k in range(n))).decode()
    key, letters = b64(1)[:36], b64(1)[:40].translate(str.maketrans("0123456789+/", "QwErTyUiOpAs"))
    digest = hashlib.sha1(b"y").hexdigest()
    texts = [(1, f"private key {b64(60)} end"), (2, f"export API_KEY={key} now"), (3, f'{{"access_token":"{key}"}}'), (4, f"the secret = {letters} here"), (5, "password=a7Xk92Lq"), (6, f"sha256={digest}"), (7, "some information there"), (8, "a1" * 100_000 + "b" * 100_000)]
    found = {(r["doc_id"], r["value"]): r["secret"] for r in secrets.scan_secrets(documents(spark, texts)).collect()}
    assert all(found[at] for at in [(1, b64(60)), (2, key), (3, key), (4, letters), (5, "a7Xk92Lq")])
    assert not found[6, digest] and not found[7, "information"] and not found[3, "access_token"] and (8, texts[7][1]) in found


def test_secret_forest_on_held_out_findings(spark):
    rows = secrets.labelled_findings(spark, 3000).withColumn("part", __import__("pyspark.sql.functions", fromlist=["hash"]).expr("pmod(hash(value), 3)"))
    forest = secrets.train_forest(rows.where("part > 0").drop("part"))
    scored = secrets.features(rows.where("part = 0")).selectExpr("label", f"{forest} as score")
    right = scored.selectExpr("avg(cast((score >= 0.5) = (label = 1) as double))").first()[0]
    assert right > 0.95


def test_prefix_hashes():
    rng = random.Random(1)
    text = "".join(rng.choice("abé") for _ in range(400))
    other = text[:150] + "#" + text[151:]
    a, b = fingerprints.PrefixHashes(text), fingerprints.PrefixHashes(other)
    for _ in range(200):
        i, j, n = rng.randrange(400), rng.randrange(400), rng.randrange(1, 20)
        if i + n <= 400 and j + n <= 400:
            assert a.equal(i, a, j, n) == (text[i : i + n] == text[j : j + n])
    assert a.common_extension(0, b, 0) == 150 and a.common_extension(151, b, 151) == 249 and a.common_extension(400, b, 0) == 0


def test_fingerprints_and_edits(spark):
    texts = [(i, t) for i, t in ((3, "alpha beta gamma delta " * 40), (1, None), (2, "x"), (5, "Ünï" * 50), (9, "alpha beta gamma delta " * 40))]
    texts += [(20 + k, f"text number {k} " * (k + 3)) for k in range(30)] + [(60, "long " * 40_000)]
    got = {r["doc_id"]: r for r in fingerprints.compare_with_edits(documents(spark, texts), partitions=5).collect()}
    assert got[3]["fingerprint"] == got[9]["fingerprint"] and len({r["fingerprint"] for r in got.values()}) == len(texts) - 1
    assert fingerprints.compare_with_edits(documents(spark, [])).count() == 0
    (alone,) = fingerprints.compare_with_edits(documents(spark, [(1, "only one")])).collect()
    assert alone["near_next"] == 1.0
    assert fingerprints.add_fingerprints(documents(spark, ODD)).count() == len(ODD)


def test_likeness_estimates_resemblance():
    rng = random.Random(2)
    words = ["".join(rng.choice("abcdefgh") for _ in range(6)) for _ in range(4000)]
    a, b = " ".join(words[:3000]), " ".join(words[1000:])
    sets = [{t[i : i + 16] for i in range(len(t) - 15)} for t in (a, b)]
    true = len(sets[0] & sets[1]) / len(sets[0] | sets[1])
    assert fingerprints.resemblance(fingerprints.fingerprint(a), fingerprints.fingerprint(b)) == pytest.approx(true, abs=0.2)


def test_toxicity(spark):
    rng = random.Random(3)
    plain = ["tree", "house", "river", "stone", "cloud", "green", "road", "light"]
    sentence = lambda bad: " ".join(rng.choices(plain, k=6) + ["scumble" + rng.choice(["a", "b", "c"])] * bad) + "."
    texts, labels = [], []
    for i in range(400):
        bad = rng.random() < 0.3
        texts.append((i, " ".join(sentence(bad and k == 2) for k in range(5))))
        labels.append((i, 1, int(bad)))
    docs, marks = documents(spark, texts + [(900, None), (901, "")]), spark.createDataFrame([*labels, (None, 1, 1), (5000, 1, None)], "doc_id long, quality int, toxic int")
    model = toxicity.train(docs, marks)
    got = {r["doc_id"]: r for r in toxicity.score(docs, model).collect()}
    aside = [i for i, _ in texts if zlib.crc32(str(i).encode()) % 4 == 2]
    truth = {i: t for i, _, t in labels}
    assert sum(got[i]["predicted"] == truth[i] for i in aside) > 0.95 * len(aside)
    assert all("scumble" in s for i in aside for s in got[i]["offending"]) and got[900]["score"] == 0 == got[901]["score"]
    assert {r["doc_id"] for r in docs.where(toxicity.held_out()).collect()} >= set(aside)
    empty = toxicity.train(documents(spark, []), marks.limit(0))
    assert toxicity.score(documents(spark, ODD), empty).where("predicted = 1").count() == 0


def test_bpe_equals_the_library(spark):
    from pathlake import _tokenizer_assets
    import tiktoken

    path = _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken")
    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(path, "rb"))}
    library = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    rng = random.Random(4)
    texts = [(i, "".join(rng.choice("ab c1!é\n\t  ñ日'sxX") for _ in range(rng.randrange(200)))) for i in range(150)]
    texts += [(1000, None), (1001, ""), (1002, "a" * 5000), (1003, "   x  y \n\n z  "), (1004, "<|endoftext|>"), (1005, "ab" * 64 + " " * 50)]
    docs = documents(spark, texts)
    got = {r["doc_id"]: r for r in bpe.encode(docs, path, _tokenizer_assets.PATTERN, round_trip=True).collect()}
    for i, t in texts:
        assert got[i]["ids"] == library.encode_ordinary(t or "") and bytes(got[i]["decoded"]) == (t or "").encode()
        assert got[i]["count"] == 7
    back = bpe.decode(bpe.encode(docs, path, _tokenizer_assets.PATTERN).select("doc_id", "ids"), path, _tokenizer_assets.PATTERN)
    assert all(bytes(r["decoded"]) == (dict(texts)[r["doc_id"]] or "").encode() for r in back.collect())
    assert bpe.encode(documents(spark, []), path, _tokenizer_assets.PATTERN).count() == 0


def water_fill(sizes, weights=(1, 2, 3), cap=3.0):
    order = sorted((s for s in sizes if s is not None)) + [None] * (None in sizes)
    w = {s: weights[k % 3] for k, s in enumerate(order)}
    total, target, free = sum(sizes.values()), dict.fromkeys(sizes, 0.0), set(sizes)
    left = float(total)
    while free:
        share = left / sum(w[s] for s in free)
        over = {s for s in free if w[s] * share > cap * sizes[s]}
        if not over:
            return {s: w[s] * share if s in free else cap * sizes[s] for s in sizes}
        left -= sum(cap * sizes[s] for s in over)
        free -= over
    return {s: cap * sizes[s] for s in sizes}


def test_mixing(spark):
    rng = random.Random(5)
    texts = [(i, " ".join(["w"] * rng.randrange(0, 60))) for i in range(2500)] + [(9001, None), (9002, ""), (9003, "a\x0bb")]
    names = ["src1", "src10", None, "src2", "tiny"]
    sources = [names[min(4, int(rng.random() ** 2 * 4.02))] for _ in texts]
    docs = documents(spark, texts, sources)
    got = mixing.copies(docs).collect()
    sizes, taken = Counter(), Counter()
    for (i, t), s in zip(texts, sources, strict=True):
        sizes[s] += len(re.findall(r"[^\x20\x09-\x0D]+", t or ""))
    targets = water_fill(dict(sizes))
    for r in got:
        assert r["source_size"] == sizes[r["source"]] and r["target"] == pytest.approx(targets[r["source"]])
        assert r["taken"] <= 3 * r["size"] and r["taken"] == r["copies"] * r["size"]
        taken[r["source"]] += r["taken"]
    for s in sizes:
        assert abs(taken[s] - targets[s]) <= 60
    again = mixing.copies(docs.repartition(7)).collect()
    assert sorted(map(str, got)) == sorted(map(str, again))
    mixed = mixing.mix(docs)
    assert mixed.columns == docs.columns and mixed.count() == sum(r["copies"] for r in got)
    assert mixing.copies(documents(spark, [])).count() == 0 == mixing.mix(documents(spark, [])).count()
    repeated = documents(spark, [(1, "a b"), (1, "a b"), (1, "c d e"), (None, "x")])
    assert mixing.copies(repeated).count() == 4 and mixing.mix(repeated).count() == mixing.copies(repeated).groupBy().sum("copies").first()[0]


def test_rounding_keeps_expectations():
    rng = random.Random(6)
    hits, n = Counter(), 4000
    for _ in range(n):
        for k, p in enumerate(mixing.round_bucket([(9, 0.3, rng.random()), (5, 0.5, rng.random()), (5, 0.7, rng.random()), (1, 0.5, rng.random())])):
            hits[k] += p
    assert [hits[k] / n for k in range(4)] == pytest.approx([0.3, 0.5, 0.7, 0.5], abs=0.04)


def brute_groups(texts, percent=75, n=5):
    sets = {}
    for i, t in texts:
        w = re.findall(r"[^\x20\x09-\x0D]+", low(t))
        sets[i] = {tuple(w[k : k + n]) for k in range(len(w) - n + 1)} if len(w) >= n else {tuple(w)} if w else set()
    label = {i: i for i in sets}
    changed = True
    while changed:
        changed = False
        for a in sets:
            for b in sets:
                x = len(sets[a] & sets[b])
                if sets[a] and sets[b] and 100 * x >= percent * (len(sets[a]) + len(sets[b]) - x) and label[a] != label[b]:
                    label[a] = label[b] = min(label[a], label[b])
                    changed = True
    return {i: (len(sets[i]), label[i]) for i in sets}


@pytest.mark.parametrize("seed", range(3))
def test_jaccard_join(spark, seed, monkeypatch):
    rng = random.Random(seed)
    monkeypatch.setattr(jaccard_join, "COMMON", 3)
    vocabulary = [f"w{k}" for k in range(60)]
    passage = rng.choices(vocabulary, k=25)
    texts = []
    for _ in range(25):
        base = rng.choices(vocabulary, k=rng.randrange(1, 60)) + passage * (rng.random() < 0.4)
        for _ in range(rng.randrange(1, 6)):
            words = list(base)
            for _ in range(rng.randrange(0, 3)):
                words[rng.randrange(len(words))] = rng.choice(vocabulary)
            texts.append((len(texts), " ".join(words)))
    texts += [(len(texts), None), (len(texts) + 1, ""), (len(texts) + 2, " \n "), (len(texts) + 3, "One two"), (len(texts) + 4, "one\ttwo"), (len(texts) + 5, "two one")]
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in jaccard_join.near_duplicates(documents(spark, texts)).collect()}
    assert got == brute_groups(texts)


def test_jaccard_join_copies_in_several_pieces(spark):
    """Two classes share common tokens and a few rare ones, and have exact copies in many partitions."""
    hot, shared = [f"hot{k}" for k in range(84)], [f"shared{k}" for k in range(10)]
    c, d = (" ".join(hot + shared + [f"{own}{k}" for k in range(10)]) for own in "cd")
    fillers = [" ".join(hot + [f"filler{i}x{k}" for k in range(300)]) for i in range(jaccard_join.COMMON + 1)]
    copies = spark.sparkContext.parallelize([(100 + k, t) for k, t in enumerate([c, d] * 12)], 24)
    docs = spark.createDataFrame(list(enumerate(fillers)), "doc_id long, text string").coalesce(1).unionByName(spark.createDataFrame(copies, "doc_id long, text string"))
    spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", "false")  # else one task reads the pieces in their order
    try:
        _, counted = jaccard_join.document_classes(docs, "doc_id", "text", 5)
        sets = jaccard_join.candidate_sets(docs, jaccard_join.common_tokens(counted), 10_000, "text", 5, 75)
        pair = sets.where("n = 100")
        assert [(r["skipped"], len(r["tokens"]), len(r["prefix"])) for r in pair.collect()] == [(10, 90, 16)] * 2
        pair = pair.selectExpr("min(class) as a", "max(class) as b")
        assert jaccard_join.verify(pair, sets, 75).count() == 1
    finally:
        spark.conf.unset("spark.sql.adaptive.coalescePartitions.enabled")


def test_one_of_each(spark):
    a, b = " ".join(f"a{k}" for k in range(60)), " ".join(f"b{k}" for k in range(60))
    texts = [(7, a), (7, a), (7, b), (9, a + " more"), (3, "x y"), (None, b), (None, None), (11, ""), (11, "")]
    got = sorted(((r["doc_id"], r["text"]) for r in jaccard_join.one_of_each(documents(spark, texts)).collect()), key=str)
    assert got == sorted([(7, a), (7, b), (3, "x y"), (None, None), (11, ""), (11, "")], key=str)
    assert jaccard_join.one_of_each(documents(spark, [])).count() == 0


def test_jaccard_join_odd_rows(spark, odd):
    got = jaccard_join.near_duplicates(odd)
    assert got.count() == odd.count()
    if odd.count():
        by_id = {r["doc_id"]: r["component_id"] for r in got.collect()}
        assert by_id[5] == 4 == by_id[None] and by_id[10] == 9 and by_id[1] == 1 and by_id[8] == 8


@pytest.mark.parametrize("local_edges", [0, 1000])
def test_components(spark, local_edges):
    edges = spark.createDataFrame([(k, k + 1) for k in range(30)] + [(100, 101), (102, 101), (7, 7)], "a long, b long")
    got = components(edges, local_edges=local_edges).collect()
    assert {r["node"]: r["label"] for r in got} == {k: 0 for k in range(31)} | {100: 100, 101: 100, 102: 100} and len(got) == 34
    partly = components(edges, rounds=1, local_edges=0).collect()
    assert len(partly) == 34 and all((r["node"] < 100) == (r["label"] < 100) and r["label"] <= r["node"] for r in partly)
    assert components(edges.limit(0), local_edges=local_edges).count() == 0


def test_least_reached_equals_plain_search():
    rng = random.Random(9)
    for _ in range(20):
        n, m = rng.randrange(1, 60), rng.randrange(0, 80)
        pairs = [(rng.randrange(n), rng.randrange(n)) for _ in range(m)]
        label = list(range(n))
        for _ in range(n):
            for a, b in pairs:
                label[a] = label[b] = min(label[a], label[b])
        u, v = (np.array([p[k] for p in pairs], int) for k in (0, 1))
        assert least_reached(u, v, n).tolist() == label


def test_licenses(spark):
    texts = [
        (1, "Licensed under CC BY-NC 4.0. All rights reserved."),
        (2, "licensed under the terms of the GNU General Public License, as published by the Free Software Foundation, version 3"),
        (3, "Licensed under the Apache License, 2.0"),
        (4, "Licensed under the Apache Licence, Version 2.0"),
        (5, None),
        (6, "general public general public license all rights all rights reserved cc. by"),
        (7, "Copyright 2020 Some Name, All rights reserved"),
        (8, "Ünï wörd9 x_y"),
    ]
    got = {r["doc_id"]: r for r in licenses.scan_licenses(documents(spark, texts)).collect()}
    assert (got[1]["n_base"], got[1]["first_word"], got[1]["last_word"], got[1]["base_labels"]) == (2, 2, 7, "cc-by,reserved")
    assert "cc-by-nc-4.0" in got[1]["labels"] and got[1]["score"] == 1.0
    assert got[2]["labels"] == "gpl,gpl-3.0" and got[3]["labels"] == "apache-2.0" and got[4]["labels"] == "" and got[4]["score"] == 0
    assert (got[5]["n_words"], got[5]["first_word"], got[5]["labels"]) == (0, None, "")
    assert (got[6]["n_base"], got[6]["first_word"], got[6]["last_word"]) == (3, 2, 10) and got[6]["base_labels"] == "cc-by,gpl,reserved"
    assert "copyright-reserved" in got[7]["labels"] and got[8]["n_words"] == 4
    assert licenses.scan_licenses(documents(spark, [])).count() == 0
    own = licenses.compile_template("t", "one <<beginOptional>>two<<endOptional>> <<var;name=x;max=2>> three")
    ends = {s: own.match(licenses.words(s), 0) for s in ("one three", "one two three", "one a b three", "one two a b three", "one a b c d three", "one")}
    assert ends == {"one three": 2, "one two three": 3, "one a b three": 4, "one two a b three": 5, "one a b c d three": -1, "one": -1}
    clashing = documents(spark, [(1, "x")]).withColumnRenamed("lang", "score")
    with pytest.raises(ValueError):
        licenses.scan_licenses(clashing, keep=("doc_id", "score"))
    assert licenses.scan_licenses(documents(spark, ODD)).count() == len(ODD)
    for bad in ("<<beginOptional>> x", "<<endOptional>> x", "<<what>> x", "<<var;name=a;max=2>>"):
        with pytest.raises(ValueError):
            licenses.compile_template("t", bad)


def test_warc(spark):
    big = "<p>" + "ö" * 600 + "</p>"
    rows = [(1, "http://a/ b", big, "x"), (2, None, big, "x"), (3, "http://c", "small", "x"), (4, "http://d", "small", "x"), (5, "u\r\nWARC-Type: fake", None, "x"), (None, "http://n", big, "x"), (7, "e", "z" * 3_000_000, "x"), (2, None, big, "x")]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string, _key string").repartition(3)
    got = sorted((tuple(r) for r in warc.round_trip(pages).drop("url").select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to").collect()), key=str)
    wanted = []
    for i, _, html, _ in rows:
        raw = (html or "").encode()
        again = html == big and i != 2
        wanted.append((i, len(raw), hashlib.sha1(raw).hexdigest(), "revisit" if again else "response", 2 if again else None))
    assert got == sorted(wanted, key=str)
    assert warc.round_trip(pages.limit(0)).count() == 0


def test_archives_are_plain_zip_and_split(spark):
    from pathlake.llm.common import fresh_path

    pages = spark.createDataFrame([(k, f"http://x/{k}", "body %d " % k * 400) for k in range(60)], "page_id long, url string, html string").coalesce(1)
    made = warc.write_archives(warc.plan_records(pages).coalesce(1), fresh_path(spark, "w"), archive_bytes=2000)
    paths = [r["path"] for r in made.collect()]
    assert len(paths) > 1 and sum(r["records"] for r in made.collect()) == 60
    with zipfile.ZipFile(paths[0].removeprefix("file://")) as z:
        assert z.testzip() is None and {i.compress_type for i in z.infolist()} == {zipfile.ZIP_STORED}
    got = warc.read_archives(made, partitions=3)
    assert {r["page_id"]: bytes(r["payload"]).decode() for r in got.collect()} == {k: "body %d " % k * 400 for k in range(60)}
    assert warc.locate_records(made, range_bytes=1).count() == 60


def test_zip64_directory():
    """A hand-made archive whose end record and entry are full and point to their wide forms."""
    data, name = b"stored bytes", b"m"
    local = struct.pack("<4sHHHHHLLLHH", b"PK\x03\x04", 45, 0, 0, 0, 0, zlib.crc32(data), 0xFFFFFFFF, 0xFFFFFFFF, 1, 0) + name + data
    wide = struct.pack("<HHQQQ", 1, 24, len(data), len(data), 0)
    entry = struct.pack("<4sHHHHHHLLLHHHHHLL", b"PK\x01\x02", 45, 45, 0, 0, 0, 0, zlib.crc32(data), 0xFFFFFFFF, 0xFFFFFFFF, 1, len(wide), 0, 0, 0, 0, 0xFFFFFFFF) + name + wide
    at = len(local)
    end64 = struct.pack("<4sQHHLLQQQQ", b"PK\x06\x06", 44, 45, 45, 0, 0, 1, 1, len(entry), at)
    tail = struct.pack("<4sLQL", b"PK\x06\x07", 0, at + len(entry), 1) + struct.pack("<4sHHHHLLH", b"PK\x05\x06", 0, 0, 0xFFFF, 0xFFFF, 0xFFFFFFFF, 0xFFFFFFFF, 3) + b"end"
    raw = local + entry + end64 + tail
    read_at = lambda o, n: raw[o : o + n]
    members = warc.directory(read_at, len(raw))
    assert members == {"m": (0, len(data), len(data), 0)}
    o, n = warc.data_range(read_at, members["m"])
    assert raw[o : o + n] == data
    packed = io.BytesIO()
    with zipfile.ZipFile(packed, "w", zipfile.ZIP_DEFLATED) as z:
        z.writestr("m", b"x" * 100)
    raw = packed.getvalue()
    with pytest.raises(ValueError):
        warc.data_range(lambda o, n: raw[o : o + n], warc.directory(lambda o, n: raw[o : o + n], len(raw))["m"])
    with pytest.raises(ValueError):
        warc.directory(lambda o, n: b"nothing here"[o : o + n], 12)


def as_pattern(template):
    """A template as an ordinary regular expression over space-separated words; an independent reading of the markup."""
    out = ""
    for k, part in enumerate(re.split(r"<<(.*?)>>", template)):
        if k % 2 == 0:
            out += "".join(re.escape(w) + " " for w in re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", low(part)))
        else:
            out += "(?:" if part == "beginOptional" else ")?" if part == "endOptional" else r"(?:\S+ ){0,%s}" % re.search(r"max=(\d+)", part)[1]
    return re.compile(r"(?:^|(?<= ))" + out)


def test_licenses_equal_plain_patterns(spark):
    rng = random.Random(8)
    texts = []
    for label, template in licenses.TEMPLATES.items():
        whole = re.sub(r"<<var.*?>>", "some name", re.sub(r"<<beginOptional>>|<<endOptional>>", "", template))
        short = re.sub(r"<<var.*?>>", "", re.sub(r"<<beginOptional>>.*?<<endOptional>>", "", template))
        words = whole.split()
        changed = words[: len(words) // 2] + ["other"] + words[len(words) // 2 + 1 :]
        texts += [(len(texts) + k, f"intro {rng.random()}\n{t}\nend") for k, t in enumerate((whole, short, " ".join(changed), whole.upper()))]
    rows = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select("doc_id", "text").collect()
    texts += [(1000 + r["doc_id"], r["text"]) for r in rows]
    got = {r["doc_id"]: r for r in licenses.scan_licenses(documents(spark, texts)).collect()}
    patterns = {label: as_pattern(t) for label, t in licenses.TEMPLATES.items()}
    for i, t in texts:
        tokens = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", low(t))
        joined = "".join(w + " " for w in tokens)
        places = [(m.start(), label) for phrase, label in licenses.PHRASES.items() for m in re.finditer(r"(?:^|(?<= ))(?=%s )" % phrase, joined)]
        at = [joined[:p].count(" ") for p, _ in places]
        base = {label for _, label in places}
        more = {label for label, p in patterns.items() if p.search(joined)}
        want = (len(tokens), len(at), min(at, default=None), max(at, default=None), ",".join(sorted(base)), ",".join(sorted(base | more)))
        assert tuple(got[i][c] for c in ("n_words", "n_base", "first_word", "last_word", "base_labels", "labels")) == want, t[:80]
        assert {m.split(":")[0] for m in got[i]["matches"].split(",") if m} == more


def test_secrets_equal_plain_search(spark):
    """Candidates, features and scores on real texts against plain Python; the forest's expression is evaluated by another engine."""
    import duckdb

    pattern = regex.compile(secrets.CANDIDATE)  # look-behinds of several widths
    texts = [(r["doc_id"], r["text"]) for r in spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select("doc_id", "text").limit(60).collect()]
    texts += [(9001, None), (9002, ""), (9003, 'x={"a":"Zk9Qw2Lm81xx"} token=ab12CD34ef56'), (9003, 'x={"a":"Zk9Qw2Lm81xx"} token=ab12CD34ef56')]
    forest = secrets.train_forest(secrets.labelled_findings(spark, 400), trees=5, depth=4)
    docs = documents(spark, texts, [None, "tests/a", "src0"])
    scored = secrets.features(secrets.candidates(docs)).withColumn("score", F.expr(forest)).collect()
    con = duckdb.connect()
    wanted = []
    for k, (i, t) in enumerate(texts):
        path = [None, "tests/a", "src0"][k % 3] or ""
        words = re.split(r"[\x20\x09-\x0D]+", t or "")
        for w, word in enumerate(words):
            found, at = list(pattern.finditer(word)), 0
            for n, m in enumerate(found):
                gap = word[found[n - 1].end() if n else 0 : m.start()]
                rest = word[m.end() : found[n + 1].start() if n + 1 < len(found) else len(word)]
                around = " ".join(words[max(0, w - 3) : w] + ([found[n - 1][0]] if n else []) + [gap, rest] + ([found[n + 1][0]] if n + 1 < len(found) else []) + words[w + 1 : w + 3])
                v = m[0]
                kinds = re.sub(r"[0-9]", "0", re.sub(r"[A-Z]", "A", re.sub(r"[a-z]", "a", v)))
                uncovered = re.sub("|".join(sorted(secrets.DICTIONARY, key=lambda x: (-len(x), x))), "", v.lower())
                size = len(v)
                row = {"size": float(size), "transitions": sum(a != b for a, b in zip(kinds, kinds[1:])) / size, "distinct": len(set(v)) / size, "digits": sum(c.isdigit() for c in v) / size, "coverage": 1 - len(uncovered) / size, "path": float(bool(re.search(secrets.HARMLESS_PATHS, path))), "near_secret": float(bool(re.search(secrets.SECRET_WORDS, around))), "near_harmless": float(bool(re.search(secrets.HARMLESS_WORDS, around))), "hexadecimal": float(bool(re.fullmatch(r"[0-9a-fA-F]+", v)))}
                wanted.append((i, w, v, row))
    assert sorted((r["doc_id"], r["word"], r["value"]) for r in scored) == sorted(x[:3] for x in wanted)
    by_key = {(r["doc_id"], r["word"], r["value"]): r for r in scored}
    for i, w, v, row in wanted[::7]:
        got = by_key[i, w, v]
        assert all(got[f] == pytest.approx(row[f]) for f in secrets.FEATURES), (v, {f: (got[f], row[f]) for f in secrets.FEATURES})
        named = re.sub(r"\b(%s)\b" % "|".join(secrets.FEATURES), r'"\1"', re.sub(r"([0-9.]+)D", r"\1::double", forest))
        sql = "select " + named + " from (select " + ", ".join(f'{x!r}::double as "{f}"' for f, x in row.items()) + ")"
        assert con.execute(sql).fetchone()[0] == pytest.approx(got["score"])


def test_toxicity_equals_plain_noisy_or(spark):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    model = toxicity.train(docs, spark.read.parquet("/root/testdata/sf0.001/labels.parquet"))
    texts = [(r["doc_id"], r["text"]) for r in docs.select("doc_id", "text").collect()] + [(-1, None), (-2, ""), (-3, "...!!\n")]
    got = {r["doc_id"]: r for r in toxicity.score(documents(spark, texts), model).collect()}
    for i, t in texts:
        sentences = []
        for s in re.split(r"[.!?\n]+", t or ""):
            words = set(re.findall(r"[^\W\d_]+", s.lower()))
            if words:
                z = model.bias + sum(model.weights.get(f, 0.0) for w in words for f in [w] + [w[:n] + "*" for n in (3, 4, 5) if len(w) > n])
                sentences.append((s.strip(), 1 / (1 + math.exp(-z))))
        total = 1 - math.prod(1 - p for _, p in sentences)
        assert got[i]["score"] == pytest.approx(total, abs=1e-9) and got[i]["predicted"] == int(got[i]["score"] >= 0.3)
        high = [s for s, p in sentences if p >= 0.3]
        if got[i]["predicted"] and high:
            assert got[i]["offending"] == high
        elif not got[i]["predicted"]:
            assert got[i]["offending"] == []


def test_fingerprints_equal_plain_arithmetic(spark):
    """Fingerprints by whole-number arithmetic, and likeness from spans found by plain comparison."""
    rng = random.Random(12)
    word = lambda: "".join(rng.choice("abcdeé") for _ in range(5))
    base = " ".join(word() for _ in range(80))
    texts = [(k, " ".join(word() for _ in range(rng.randrange(0, 60)))) for k in range(12)]
    texts += [(20, base), (21, base[:150] + "#" + base[151:]), (22, "a" * 20), (23, "a" * 5000), (24, None), (25, ""), (None, "null id"), (26, base), (26, base)]
    got = fingerprints.compare_with_edits(documents(spark, texts), partitions=3).collect()

    def plain(t):
        points = [ord(c) + 1 for c in t]
        whole = [sum(c * pow(b, j, p) for j, c in enumerate(points)) % p for b, p in zip(fingerprints.BASES, fingerprints.PRIMES)]
        w, p, b = min(16, len(points)), fingerprints.PRIMES[0], fingerprints.BASES[0]
        spans = [sum(c * pow(b, j, p) for j, c in enumerate(points[k : k + w])) % p for k in range(len(points) - w + 1)] if points else []
        values = sorted({((h + 1) * 0x9E3779B97F4A7C15 % 2**64) >> 32 for h in spans})[:64]
        return "".join(f"{x:08x}" for x in [len(points), *whole, *values])

    order = sorted(((i, t or "") for i, t in texts), key=lambda x: (x[0] is not None, x[0] or 0, x[1]))
    want = []
    for k, (i, t) in enumerate(order):
        after = order[(k + 1) % len(order)][1]
        half = len(t) // 2
        edited = t[: len(t) - half] + after[:half]
        want.append((i, len(t), hashlib.sha256(edited.encode()).hexdigest(), plain(t), plain(edited)))
    rows = sorted(got, key=lambda r: (r["doc_id"] is not None, r["doc_id"] or 0))
    assert sorted(map(str, want)) == sorted(str(tuple(r[c] for c in ("doc_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint"))) for r in rows)
    by_id = {r["doc_id"]: r for r in rows}
    for k, (i, t) in enumerate(order):
        after = order[(k + 1) % len(order)][1]
        if i == 26:  # two rows
            continue
        near = by_id[i]["near_next"]
        front = next((n for n in range(min(len(t), len(after))) if t[n] != after[n]), min(len(t), len(after)))
        assert 0 <= near <= 1 and (near == 1) == (t == after) and near >= min(0.999, front / max(1, len(t), len(after)))
        assert by_id[i]["near_edited"] >= min(0.999, (len(t) - len(t) // 2) / max(1, len(t)))
    assert by_id[20]["near_next"] > 0.95 and by_id[22]["near_next"] < 0.01


def test_hot_payload_is_split(spark):
    """One payload in nine of ten pages: the adaptive join deals its rows out to several tasks."""
    settings = {"spark.sql.shuffle.partitions": 16, "spark.sql.autoBroadcastJoinThreshold": -1, "spark.sql.adaptive.coalescePartitions.enabled": "false", "spark.sql.adaptive.advisoryPartitionSizeInBytes": "4k", "spark.sql.adaptive.skewJoin.skewedPartitionThresholdInBytes": "4k", "spark.sql.adaptive.skewJoin.skewedPartitionFactor": "1.5"}
    for k, v in settings.items():
        spark.conf.set(k, str(v))
    try:
        hot = "h" * 1200
        pages = spark.range(0, 6000, 1, 12).selectExpr("id as page_id", "concat('http://x/', id) as url", f"if(id % 10 > 0, '{hot}', sha2(cast(id as string), 256)) as html")
        counts = [r["count"] for r in warc.plan_records(pages).withColumn("p", F.spark_partition_id()).groupBy("p").agg(F.count(F.lit(1)).alias("count"), F.max(F.md5("html"))).collect()]
        assert sum(counts) == 6000 and max(counts) < 3000
        kinds = {r["record_type"]: r["count"] for r in warc.plan_records(pages).groupBy("record_type").count().collect()}
        assert kinds == {"response": 601, "revisit": 5399}
    finally:
        for k in settings:
            spark.conf.unset(k)
    spark.conf.set("spark.sql.shuffle.partitions", 4)
