from collections import Counter

import corpus_pipeline
from sketchnn.llm import decontam, mixing, simhash
from sketchnn.llm.sharding import jump_shards  # noqa: F401
from tests.llm.test_decontam import brute
from tests.llm.test_simhash import brute_components, brute_fingerprint
from tests.llm.test_sharding_mixing import jump


def test_stages_against_brute_force(spark):
    sf_dir = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    extra = spark.createDataFrame([(9001, "123 456", "en", "src0", 7), (9002, None, None, None, None), (9003, "", "en", None, 0)], docs.schema)
    docs = docs.unionByName(extra)
    columns = docs.columns
    kept = corpus_pipeline.language_id(spark, docs, sf_dir)
    assert kept.columns == columns
    assert {r.doc_id for r in docs.select("doc_id").collect()} - {r.doc_id for r in kept.select("doc_id").collect()} == {9001, 9002, 9003}
    rows = {r.doc_id: r.text for r in kept.collect()}

    marks = {i: brute_fingerprint(t) for i, t in rows.items()}
    roots = brute_components(sorted(rows), lambda a, b: (marks[a] ^ marks[b]).bit_count() <= 4)
    got = {r.doc_id: (r.fingerprint, r.component_id) for r in simhash.near_duplicate_report(kept).collect()}
    assert got == {i: (f"{marks[i]:016x}", roots[i]) for i in rows}
    single = corpus_pipeline.near_dedup(spark, kept, sf_dir)
    assert single.columns == columns and {r.doc_id for r in single.collect()} == set(roots.values())

    items = [(r.item_id, r.text) for r in spark.read.parquet(f"{sf_dir}/benchmark.parquet").collect()]
    clean = {r[0] for r in brute([(r.doc_id, r.text) for r in single.collect()], items) if not r[5]}
    left = corpus_pipeline.decontaminate(spark, single, sf_dir)
    assert left.columns == columns and {r.doc_id for r in left.collect()} == clean and len(clean) < single.count()

    mixed = corpus_pipeline.mix_sources(spark, left, sf_dir)
    copies = {r.doc_id: r.copies for r in mixing.mix(left).collect()}
    assert mixed.columns == columns and Counter(r.doc_id for r in mixed.collect()) == Counter({i: n for i, n in copies.items() if n})
    out = corpus_pipeline.shard(spark, mixed, sf_dir).collect()
    assert Counter((r.doc_id, r.shard) for r in out) == Counter({(i, jump(i, 8)): n for i, n in copies.items() if n})
    assert decontam.QUERY_WORDS > 0


def test_language_stage_decides_by_its_model(spark):
    """Letters in no order and scripts never learnt go, writing stays; without labels all texts with a letter stay."""
    sf_dir = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text", "lang", "source", "n_chars")
    odd = ["xqzv wkjh pqtr zzxv bnmq wrtp xkcd", "\u65e5\u672c\u8a9e\u306e\u30c6\u30ad\u30b9\u30c8", "\u042d\u0442\u043e \u0440\u0443\u0441\u0441\u043a\u0438\u0439", "12 34", None]
    extra = spark.createDataFrame([(9000 + i, t, None, "src0", 0) for i, t in enumerate(odd)], docs.schema)
    kept = {r.doc_id for r in corpus_pipeline.language_id(spark, docs.unionByName(extra), sf_dir).collect()}
    assert kept == {r.doc_id for r in docs.filter(r"text rlike '\\p{L}'").collect()} and len(kept) > 190
    bare = corpus_pipeline.language_id(spark, docs.unionByName(extra).selectExpr("doc_id", "text", "string(null) as lang", "source", "n_chars"), sf_dir)
    assert {r.doc_id for r in bare.collect()} == kept | {9000, 9001, 9002}


def test_run_and_empty(spark):
    whole = corpus_pipeline.run(spark, "/root/testdata/sf0.001")
    assert whole.count() > 0 and {"doc_id", "shard", "slot"} <= set(whole.columns)
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").limit(0)
    for _, stage in corpus_pipeline.STAGES:
        docs = stage(spark, docs, "/root/testdata/sf0.001")
        assert docs.count() == 0


def test_clashing_columns(spark):
    """Columns called like those the stages work with pass through untouched."""
    sf_dir = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    names = ["score", "_k_id", "fingerprint", "size", "copies", "shard", "block", "spans", "a.b", "_hash", "_copy"]
    odd = docs.selectExpr("*", *[f"concat('{n}', doc_id) AS `{n}`" for n in names])
    for _, stage in corpus_pipeline.STAGES[:-1]:
        plain, odd = stage(spark, docs, sf_dir), stage(spark, odd, sf_dir)
        assert odd.columns == [*docs.columns, *names]
        assert Counter(r[0] for r in odd.collect()) == Counter(r[0] for r in plain.collect())
        assert all(r[len(docs.columns) + i] == f"{n}{r[0]}" for r in odd.limit(5).collect() for i, n in enumerate(names))
        docs = plain
    assert corpus_pipeline.STAGES[-1][1](spark, odd, sf_dir).count() == docs.count()
