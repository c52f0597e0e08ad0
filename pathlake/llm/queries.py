"""The queries of the training-data operators and their DuckDB SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pathlake.llm import bpe, fingerprints, jaccard_join, licenses, mixing, secrets, toxicity, warc
from pathlake.llm.common import LOWER, UPPER, ascii_lower, read
from pathlake.llm.exact_dedup import exact_duplicates
from pathlake.llm.line_dedup import drop_frequent_lines

SQL_LOWER = f"translate(coalesce(text, ''), '{UPPER}', '{LOWER}')"


def op1_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every page through an archive and back; see warc.round_trip for nulls, ties and empty tables."""
    return warc.round_trip(read(spark, sf_dir, "pages")).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


OP1_SQL = """
with p as (select page_id, coalesce(html, '') as body from pages),
g as (select body, max(page_id) as keep from p where strlen(body) >= 1000 group by body)
select page_id, strlen(body) as payload_bytes, sha1(body) as payload_digest,
  case when keep is not null and page_id is distinct from keep then 'revisit' else 'response' end as record_type,
  case when page_id is distinct from keep then keep end as refers_to
from p left join g using (body)
"""


def op2_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Groups of equal texts; see exact_dedup.exact_duplicates for nulls, ties, repeated rows and empty tables."""
    body = ascii_lower(F.coalesce("text", F.lit("")))
    return exact_duplicates(read(spark, sf_dir, "documents"), carry=[F.sha2(body, 256).alias("text_sha256")])


OP2_SQL = f"""
with n as (select doc_id, {SQL_LOWER} as body from documents),
g as (select body, max(doc_id) as keep_id, count(*) as group_size from n group by body)
select doc_id, keep_id, group_size, doc_id is not distinct from keep_id as kept, sha256(body) as text_sha256
from n join g using (body)
"""


def op3_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Candidates of every document with the verdict of a forest trained on findings made by rule."""
    return secrets.scan_secrets(read(spark, sf_dir, "documents"))


def op4_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents without the lines that ten or more hold; see line_dedup.drop_frequent_lines for nulls and repeated ids."""
    out = drop_frequent_lines(read(spark, sf_dir, "documents"))
    return out.select("doc_id", "n_lines", "n_dropped", F.sha2("text", 256).alias("kept_sha256"))


OP4_SQL = f"""
with s as (select doc_id, string_split(coalesce(text, ''), chr(10)) as lines from documents),
l as (select doc_id, unnest(lines) as line, generate_subscripts(lines, 1) as pos from s),
k as (select doc_id, pos, line,
        translate(trim(line, ' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)), '{UPPER}', '{LOWER}') as key from l),
f as (select key from k where length(key) >= 1 group by key having count(distinct doc_id) >= 10)
select doc_id, count(*) as n_lines, count(f.key) as n_dropped,
  sha256(coalesce(string_agg(case when f.key is null then line end, chr(10) order by pos), '')) as kept_sha256
from k left join f using (key) group by doc_id
"""

def op5_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Fingerprints of every document and of its edited text; see fingerprints.compare_with_edits for nulls and ties."""
    return fingerprints.compare_with_edits(read(spark, sf_dir, "documents"))


def op6_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Scores of every document, and the sentences that made those of predicted ones; null and empty texts score 0."""
    docs = read(spark, sf_dir, "documents")
    out = toxicity.score(docs.select("doc_id", "text"), toxicity.train(docs, read(spark, sf_dir, "labels")))
    return out.select("doc_id", toxicity.held_out().alias("held_out"), "score", "predicted", "offending")


def op7_bpe(spark: SparkSession, sf_dir: str, docs: DataFrame | None = None) -> DataFrame:
    """Digests of every document's token ids and of what they decode to; null counts as empty, repeated rows repeat."""
    from pathlake import _tokenizer_assets

    docs = (read(spark, sf_dir, "documents") if docs is None else docs).select("doc_id", "text")
    out = bpe.encode(docs, _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), _tokenizer_assets.PATTERN, round_trip=True)
    return out.select(
        "doc_id",
        F.size("ids").cast("long").alias("n_tokens"),
        F.sha2(F.concat_ws(",", F.col("ids").cast("array<string>")), 256).alias("ids_sha256"),
        F.sha2("decoded", 256).alias("decoded_sha256"),
    )


def op8_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What the mix takes of every document; see mixing.copies for nulls, repeated rows and empty tables."""
    return mixing.copies(read(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", "target", "taken")


def op9_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Components of near duplicates; see jaccard_join.near_duplicates for nulls, repeated ids and empty tables."""
    return jaccard_join.near_duplicates(read(spark, sf_dir, "documents"))


def op10_licenses(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Words, phrases and licences of every document; null counts as empty, repeated rows repeat."""
    return licenses.scan_licenses(read(spark, sf_dir, "documents"))


OP9_SQL = f"""
with recursive w as (select doc_id, regexp_extract_all({SQL_LOWER}, '[^\\x20\\x09-\\x0D]+') as ws from documents),
s as (select distinct doc_id, array_to_string(ws[i:i + 4], ' ') as g from (select doc_id, ws, unnest(range(1, greatest(len(ws) - 4, 1) + 1)) as i from w where len(ws) > 0)),
n as (select doc_id, count(*) as n from s group by doc_id),
l as (select a.doc_id as a, b.doc_id as b from s a join s b on a.g = b.g and a.doc_id <> b.doc_id join n x on x.doc_id = a.doc_id join n y on y.doc_id = b.doc_id
  group by a.doc_id, b.doc_id, x.n, y.n having 100 * count(*) >= 75 * (x.n + y.n - count(*))),
r as (select doc_id, doc_id as reached from documents union select r.doc_id, l.b from r join l on r.reached = l.a)
select d.doc_id, coalesce(n.n, 0) as n_shingles, (select min(reached) from r where r.doc_id = d.doc_id) as component_id from documents d left join n using (doc_id)
"""


def mix_targets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The part of op8 that SQL can say: sizes and targets."""
    return mixing.copies(read(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", F.round("target", 4).alias("target"))


MIX_TARGETS_SQL = """
with d as (select doc_id, source, cast(len(regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+')) as bigint) as size from documents),
z as (select source, cast(sum(size) as bigint) as source_size, (row_number() over (order by source nulls last) - 1) % 3 + 1 as w from d group by source),
c as (select *, 3.0::double * source_size as cap, 3.0::double * source_size / w as r, (select sum(size) from d)::double as whole from z),
k as (select *, (whole - (sum(cap) over (order by r, source nulls last rows unbounded preceding) - cap)) / sum(w) over (order by r, source nulls last rows between current row and unbounded following) as level from c),
v as (select arg_min(level, r) as level from k where level <= r)
select doc_id, size, source_size, round(least(cap, v.level * w), 4) as target from d join c on d.source is not distinct from c.source, v
"""


def license_phrases(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The part of op10 that SQL can say: words and places of phrases."""
    return licenses.scan_licenses(read(spark, sf_dir, "documents")).select("doc_id", "n_words", "n_base", "first_word", "last_word", "base_labels")


LICENSE_PHRASES_SQL = f"""
with w as (select doc_id, regexp_extract_all({SQL_LOWER}, '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+') as ws from documents),
p as (select * from (values ('cc by', 'cc-by', 2), ('general public license', 'gpl', 3), ('all rights reserved', 'reserved', 3)) t(phrase, label, k)),
f as (select doc_id, i - 1 as place, label from (select doc_id, ws, unnest(range(1, len(ws) + 1)) as i from w where len(ws) > 0) join p on array_to_string(ws[i:i + k - 1], ' ') = phrase)
select w.doc_id, len(ws) as n_words, count(place) as n_base, min(place) as first_word, max(place) as last_word, coalesce(string_agg(distinct label, ',' order by label), '') as base_labels
from w left join f using (doc_id) group by w.doc_id, len(ws)
"""

QUERIES = {
    "mix_targets": mix_targets,
    "license_phrases": license_phrases,
    "op1_warc": op1_warc,
    "op2_exact_dedup": op2_exact_dedup,
    "op3_secrets": op3_secrets,
    "op4_line_dedup": op4_line_dedup,
    "op5_fingerprints": op5_fingerprints,
    "op6_toxicity": op6_toxicity,
    "op7_bpe": op7_bpe,
    "op8_mixing": op8_mixing,
    "op9_jaccard_join": op9_jaccard_join,
    "op10_licenses": op10_licenses,
}
ORACLES = {"op1_warc": OP1_SQL, "op2_exact_dedup": OP2_SQL, "op4_line_dedup": OP4_SQL, "op9_jaccard_join": OP9_SQL, "mix_targets": MIX_TARGETS_SQL, "license_phrases": LICENSE_PHRASES_SQL}
