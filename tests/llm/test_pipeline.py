"""The pipeline against its stages in plain Python, and the queries' SQL."""

import base64
import hashlib
import math
import re
from collections import Counter

import duckdb
import pytest

import corpus_pipeline
from pathlake.llm import mixing, queries, toxicity
from pathlake.llm.common import read
from test_operators import brute_groups, low, water_fill

SF = "/root/testdata/sf0.001"
WORDS = r"[^\x20\x09-\x0D]+"


def plain_score(model, text):
    clean = 1.0
    for s in re.split(r"[.!?\n]+", text or ""):
        if words := set(re.findall(r"[^\W\d_]+", s.lower())):
            clean /= 1 + math.exp(model.bias + sum(model.weights.get(f, 0.0) for w in words for f in toxicity.features(w)))
    return 1 - clean


@pytest.fixture(scope="module")
def folder(spark, tmp_path_factory):
    """A part of the given documents, with repeated rows, nulls and texts that the stages must treat alike."""
    path = str(tmp_path_factory.mktemp("corpus"))
    docs = spark.read.parquet(f"{SF}/documents.parquet").where("n_chars < 6000")
    some = docs.orderBy("doc_id").limit(120)
    extra = [(9001, None, "en", "src0", None), (9002, "", "en", None, 0), (9003, "two words", "en", "src1", 9), (9003, "two words", "en", "src1", 9), (None, "no id at all", "en", "src2", 12)]
    some.unionByName(spark.createDataFrame(extra, docs.schema)).write.parquet(f"{path}/documents.parquet")
    spark.read.parquet(f"{SF}/labels.parquet").write.parquet(f"{path}/labels.parquet")
    return path


def test_run_equals_plain_python(spark, folder):
    from pathlake import _tokenizer_assets
    import tiktoken

    docs = read(spark, folder, "documents")
    model = toxicity.train(docs, read(spark, folder, "labels"))
    given = [(r["doc_id"], r["text"], r["source"]) for r in docs.collect()]

    kept = [r for r in given if plain_score(model, r[1]) < toxicity.THRESHOLD]
    staged = corpus_pipeline.drop_toxic(spark, docs, folder)
    assert staged.columns == docs.columns and Counter((r["doc_id"], r["text"]) for r in staged.collect()) == Counter(r[:2] for r in kept)

    space = " \t\n\x0b\x0c\r"
    keys = [(i, [low(line.strip(space)) for line in (t or "").split("\n")]) for i, t, _ in kept]
    seen = Counter(k for i, k in {(i, k) for i, own in keys for k in own if k})
    lined = [(i, "\n".join(line for line, k in zip((t or "").split("\n"), own, strict=True) if not k or seen[k] < 10), s) for (i, t, s), (_, own) in zip(kept, keys, strict=True)]
    staged = corpus_pipeline.drop_common_lines(spark, staged, folder)
    rows = staged.collect()
    assert Counter((r["doc_id"], r["text"]) for r in rows) == Counter(r[:2] for r in lined) and all(r["n_chars"] == len(r["text"]) for r in rows)

    numbered = [(k, t) for k, (_, t, _) in enumerate(lined)]
    groups = {}
    for k, (n, label) in brute_groups(numbered).items():
        groups.setdefault(label if n else ("alone", k), []).append(k)
    wanted = Counter()
    for own in groups.values():
        wanted[min((lined[k][0] is None, lined[k][0] or 0) for k in own)] += 1
    staged = corpus_pipeline.drop_near_duplicates(spark, staged, folder)
    rows = staged.collect()
    assert staged.columns == docs.columns and Counter((r["doc_id"] is None, r["doc_id"] or 0) for r in rows) == wanted

    sizes = Counter()
    for r in rows:
        sizes[r["source"]] += len(re.findall(WORDS, r["text"] or ""))
    targets, taken = water_fill(dict(sizes)), Counter()
    plan = mixing.copies(staged).collect()
    for r in plan:
        assert r["taken"] <= 3 * r["size"]
        taken[r["source"]] += r["taken"]
    largest = max(r["size"] for r in plan)
    assert all(abs(taken[s] - targets[s]) <= largest for s in sizes)
    staged = corpus_pipeline.mix_sources(spark, staged, folder)
    mixed = staged.collect()
    assert Counter(r["doc_id"] for r in mixed) == Counter({r["doc_id"]: r["copies"] for r in plan if r["copies"]})

    path = _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken")
    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(path, "rb"))}
    library = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    sha = lambda b: hashlib.sha256(b).hexdigest()
    want = Counter()
    for r in mixed:
        ids = library.encode_ordinary(r["text"])
        want[r["doc_id"], len(ids), sha(",".join(map(str, ids)).encode()), sha(r["text"].encode())] += 1
    assert Counter(tuple(r) for r in corpus_pipeline.encode(spark, staged, folder).collect()) == want
    assert Counter(tuple(r) for r in corpus_pipeline.run(spark, folder).collect()) == want


def test_pipeline_takes_empty_and_odd_tables(spark):
    docs = read(spark, SF, "documents")
    odd = spark.createDataFrame([(1, None, None, None, None), (2, "", "en", "s", 0), (3, "a b c", "en", None, 5), (3, "a b c", "en", None, 5), (None, "x y", "en", "s", 3)], docs.schema)
    for table, most in ((docs.limit(0), 0), (odd, 6)):
        now = table
        for _, stage in corpus_pipeline.STAGES:
            now = stage(spark, now, SF)
        ids = {r["doc_id"] for r in now.collect()}
        assert now.count() <= most and ids <= {3, None}


@pytest.mark.parametrize("name", sorted(queries.ORACLES))
def test_queries_equal_their_sql(spark, name):
    con = duckdb.connect()
    for t in ("documents", "pages", "labels"):
        con.execute(f"create view {t} as select * from '{SF}/{t}.parquet'")
    wanted = con.execute(queries.ORACLES[name])
    columns = [d[0] for d in wanted.description]
    got = queries.QUERIES[name](spark, SF)
    assert sorted(got.columns) == sorted(columns)
    assert sorted(map(str, (tuple(r) for r in got.select(*columns).collect()))) == sorted(map(str, wanted.fetchall()))
