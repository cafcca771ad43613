"""The thin queries of the operators, each over whole tables, and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .exact_dedup import deduplicate
from .fingerprints import fingerprint_documents
from .kdtree_sharding import shard_by_tree
from .language_id import LanguageId
from .length_histogram import length_histogram, with_suffix_sums
from .near_dedup import NearDedup
from .packing import Packer
from .pii_surrogates import replace_personal_data
from .source_mixing import SourceMix
from .storage import settle
from .tokenizing import WordTokenizer
from .toxicity import Toxicity


def tokenizer_path(name: str = "word_bpe_49k.json") -> str:
    from disttrain import _tokenizer_assets

    return _tokenizer_assets.path(name)


def _read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def op1_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return Toxicity().score(_read(spark, sf_dir, "documents"), _read(spark, sf_dir, "labels"))


def op2_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shard_by_tree(_read(spark, sf_dir, "documents"), 24)


def op3_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    return replace_personal_data(_read(spark, sf_dir, "documents").select("doc_id", "text"), key="surrogates-1")


def op4_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprint_documents(_read(spark, sf_dir, "documents"))


def op5_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return SourceMix().digest(_read(spark, sf_dir, "documents"))


def op6_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return NearDedup(words=3, percent=85, bands=26, rows=5).link(_read(spark, sf_dir, "documents"))


def op7_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return Packer(WordTokenizer(tokenizer_path())).run(_read(spark, sf_dir, "documents"))


def op8_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return deduplicate(_read(spark, sf_dir, "documents"))


def op9_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return with_suffix_sums(settle(length_histogram(_read(spark, sf_dir, "documents"), WordTokenizer(tokenizer_path()))))


def op10_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _read(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    held = F.crc32(F.col("doc_id").cast("string").cast("binary")) % 4 == 2
    model = LanguageId()
    out = model.predict(docs, model.train(docs.where(~held)))
    return out.select("doc_id", F.coalesce(held, F.lit(False)).alias("held_out"), "lang_pred", "score", "rejected")


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_toxicity": op1_toxicity,
        "op2_sharding": op2_sharding,
        "op3_pii": op3_pii,
        "op4_fingerprints": op4_fingerprints,
        "op5_mixing": op5_mixing,
        "op6_near_dedup": op6_near_dedup,
        "op7_packing": op7_packing,
        "op8_exact_dedup": op8_exact_dedup,
        "op9_token_counts": op9_token_counts,
        "op10_language_id": op10_language_id,
    }


def oracle_sql() -> dict[str, str]:
    return {
        "op8_exact_dedup": r"""
            with d as (select doc_id, regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]+', ' ', 'g') as norm from documents)
            select doc_id, min(doc_id) over w as keep_id, count(*) over w as group_size, doc_id = min(doc_id) over w as kept, sha256(norm) as text_sha256
            from d window w as (partition by norm)
        """,
        "op6_near_dedup": r"""
            with recursive w as (select doc_id, regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') as w from documents),
            s as (select distinct doc_id, case when len(w) >= 3 then array_to_string(w[i:i + 2], ' ') else array_to_string(w, ' ') end as sh from (select doc_id, w, unnest(range(1, greatest(len(w) - 2, 1) + 1)) as i from w where len(w) > 0)),
            n as (select doc_id, count(*) as n from s group by 1),
            p as (select a.doc_id as a, b.doc_id as b, count(*) as i from s a join s b on a.sh = b.sh and a.doc_id < b.doc_id group by 1, 2),
            l as (select a, b from p join n x on x.doc_id = a join n y on y.doc_id = b where 100 * i >= 85 * (x.n + y.n - i)),
            e as (select a, b from l union all select b, a from l),
            r(id, root) as (select a, b from e union select r.id, e.b from r join e on r.root = e.a),
            c as (select id, min(root) as m from r group by 1),
            o as (select d.doc_id, coalesce(n.n, 0) as n_shingles, least(d.doc_id, coalesce(c.m, d.doc_id)) as component_id from documents d left join n on n.doc_id = d.doc_id left join c on c.id = d.doc_id)
            select doc_id, n_shingles, component_id, component_id = doc_id as kept from o
        """,
    }
