"""The SQL surface: byte functions and table functions."""

from __future__ import annotations

from regroup.queries.registry import query
from regroup.sources.tables import load_table


def _views(spark, sf_dir):
    from regroup.functions.udfs import register_all  # needs a running session
    register_all(spark)
    load_table(spark, sf_dir, "documents").createOrReplaceTempView("rg_documents")


@query("SELECT doc_id, sha256(text) AS sha256 FROM documents")
def udf_sha_roundtrip(spark, sf_dir):
    _views(spark, sf_dir)
    return spark.sql("SELECT doc_id, sha2(decompress_bytes(compress_bytes(cast(text AS binary), 'zstd'), 'zstd'), 256) AS sha256 FROM rg_documents")


@query()
def udf_compress_len(spark, sf_dir):
    _views(spark, sf_dir)
    return spark.sql("SELECT source, sum(gz_len(cast(text AS binary), 6)) AS out, sum(octet_length(text)) AS raw FROM rg_documents GROUP BY source")


@query("SELECT doc_id, CAST(strlen(text) AS BIGINT) AS covered FROM documents WHERE text <> ''")
def udtf_chunks(spark, sf_dir):
    _views(spark, sf_dir)
    return spark.sql("SELECT doc_id, sum(c.len) AS covered FROM rg_documents, LATERAL chunk_udtf(cast(text AS binary), 512) c GROUP BY doc_id")


@query("SELECT doc_id, sha256(text) AS sha256 FROM documents WHERE text IS NOT NULL")
def udf_bwt_roundtrip(spark, sf_dir):
    _views(spark, sf_dir)
    return spark.sql("SELECT doc_id, sha2(unbwt_bytes(bwt_bytes(cast(text AS binary))), 256) AS sha256 FROM rg_documents WHERE text IS NOT NULL")


@query("SELECT doc_id, [doc_id, n_chars, -n_chars] AS back FROM documents")
def udf_varint_roundtrip(spark, sf_dir):
    _views(spark, sf_dir)
    return spark.sql("SELECT doc_id, unvarint_bytes(varint_bytes(array(doc_id, n_chars, -n_chars))) AS back FROM rg_documents")


@query("SELECT count(DISTINCT text) AS texts, TRUE AS same FROM documents WHERE text <> ''")
def udf_super_features(spark, sf_dir):
    """Equal texts have equal super-features."""
    _views(spark, sf_dir)
    return spark.sql("SELECT count(*) AS texts, min(kinds) = 1 AND max(kinds) = 1 AS same FROM (SELECT text, count(DISTINCT sf_bytes(cast(text AS binary), 4)) AS kinds FROM rg_documents WHERE text <> '' GROUP BY text)")


@query("SELECT source, doc_id // 64 AS part, sha256(string_agg(text, '' ORDER BY doc_id)) AS sha256 FROM documents WHERE text IS NOT NULL GROUP BY ALL")
def udaf_concat_ordered(spark, sf_dir):
    _views(spark, sf_dir)
    return spark.sql("SELECT source, doc_id div 64 AS part, sha2(concat_ordered(cast(text AS binary), doc_id), 256) AS sha256 FROM rg_documents WHERE text IS NOT NULL GROUP BY source, doc_id div 64")


@query("SELECT doc_id // 64 AS part, CAST(sum(strlen(text)) AS BIGINT) AS raw, TRUE AS smaller FROM documents GROUP BY part HAVING sum(strlen(text)) > 1000")
def udaf_compressed_size(spark, sf_dir):
    _views(spark, sf_dir)
    sizes = spark.sql("SELECT doc_id div 64 AS part, compressed_size(cast(text AS binary)) AS out FROM rg_documents GROUP BY doc_id div 64")
    raw = spark.sql("SELECT doc_id div 64 AS part, sum(octet_length(text)) AS raw FROM rg_documents GROUP BY doc_id div 64")
    return raw.join(sizes, "part").where("raw > 1000").selectExpr("part", "raw", "out < raw AS smaller")


@query("SELECT doc_id // 256 AS part, count(*) AS held FROM documents GROUP BY part")
def udaf_bloom(spark, sf_dir):
    """Every value passes the filter of its group."""
    _views(spark, sf_dir)
    filters = spark.sql("SELECT doc_id div 256 AS part, bloom_bits(doc_id) AS bits FROM rg_documents GROUP BY doc_id div 256")
    filters.createOrReplaceTempView("rg_filters")
    return spark.sql("SELECT d.doc_id div 256 AS part, count(*) AS held FROM rg_documents d JOIN rg_filters f ON f.part = d.doc_id div 256 WHERE bloom_has(f.bits, d.doc_id) GROUP BY d.doc_id div 256")


@query("SELECT source, CAST(sum(strlen(text)) AS BIGINT) AS bytes, TRUE AS four FROM documents WHERE text <> '' GROUP BY source")
def sql_surface_lateral(spark, sf_dir):
    """Chunks as a view over a lateral table function, and an aggregate over it, in SQL alone."""
    _views(spark, sf_dir)
    spark.sql("CREATE OR REPLACE TEMPORARY VIEW rg_chunks AS SELECT d.source, d.doc_id, c.* FROM rg_documents d, LATERAL chunk_udtf(cast(d.text AS binary), 512) c")
    return spark.sql("SELECT source, sum(len) AS bytes, min(size(sf)) = 4 AS four FROM rg_chunks GROUP BY source")


@query("SELECT 'c_pages' AS object_id, CAST(sum(strlen(coalesce(html, '')) + 1) AS BIGINT) AS bytes FROM pages")
def udtf_recipe(spark, sf_dir):
    """The bytes that a pack's recipe gives back, read by a table function."""
    from regroup.config import ChunkSpec
    from regroup.plans import codec as plans
    from regroup.queries.core import CFG, STRIPE
    from regroup.sources.tables import corpus

    _views(spark, sf_dir)
    plans.regroup_compress(corpus(spark, sf_dir, "c_pages", STRIPE), CFG.but(chunks=ChunkSpec("fixed", 2048))).createOrReplaceTempView("rg_pack")
    return spark.sql("SELECT p.object_id, sum(r.byte_len) AS bytes FROM (SELECT object_id, codec, blob FROM rg_pack WHERE kind = 'recipe') p, LATERAL recipe_udtf(p.codec, p.blob) r GROUP BY p.object_id")


@query("SELECT source, CAST(sum(strlen(text)) AS BIGINT) AS raw, TRUE AS smaller FROM documents GROUP BY source")
def udf_compress_facts(spark, sf_dir):
    return udf_compress_len(spark, sf_dir).selectExpr("source", "raw", "out < raw AS smaller")
