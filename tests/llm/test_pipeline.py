"""The pipeline's stages, each on its own input, and as a whole."""

from collections import Counter

import corpus_pipeline as p
from tokenizers import Tokenizer

from pathviews.llm import bpe, minhash_dedup, mixing, quality_rules, secret_scan

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def texts(frame):
    return Counter((r["doc_id"], r["text"]) for r in frame.collect())


def test_stages(spark, rows, tmp_path):
    frame = spark.createDataFrame([(*r, len(r[1] or "")) for r in rows], "doc_id long, text string, lang string, source string, n_chars long")
    labels = spark.createDataFrame([(i, 1, 0) for i, *_ in rows if i is not None], "doc_id long, quality int, toxic int")
    frame.write.parquet(f"{tmp_path}/documents.parquet")
    labels.write.parquet(f"{tmp_path}/labels.parquet")
    assert [n for n, _ in p.STAGES][1] == "MinHash near-dedup"
    d = spark.read.parquet(f"{tmp_path}/documents.parquet")
    good = p.settle(p.drop_bad(spark, d, str(tmp_path)))
    assert good.columns == COLUMNS
    want = Counter((r["doc_id"], r["n_words"]) for r in quality_rules.judged(d, labels).where("kept").collect())
    assert Counter((r["doc_id"], len(bpe.regex.findall(r"[^\x20\x09-\x0D]+", r["text"]))) for r in good.collect()) == want
    single = p.settle(p.drop_near_duplicates(spark, d, str(tmp_path)))
    groups = minhash_dedup.near_duplicates(d, p.NEAR_PLAN, p.NEAR_WORDS).collect()
    linked = {r["component_id"] for r in groups if r["n_shingles"] and r["component_id"] is not None}
    alone = sum(1 for r in groups if not r["n_shingles"] or r["component_id"] is None)
    assert single.count() == len(linked) + alone and single.columns == COLUMNS
    clean = p.settle(p.put_out_secrets(spark, d, str(tmp_path)))
    assert clean.count() == len(rows) and clean.columns == COLUMNS
    assert clean.where("n_chars <> length(text)").isEmpty()
    assert secret_scan.secrets(clean).where("n_assign + n_access + n_hex > 0").isEmpty()
    same = {r["doc_id"] for r in secret_scan.secrets(d).where("spans = ''").collect()}
    before = texts(d)
    assert all(before[k] for k in texts(clean) if k[0] in same)
    mixed = p.settle(p.mix(spark, d, str(tmp_path)))
    copies = Counter()
    for r in mixing.mixed(d).collect():
        copies[r["doc_id"]] += round(r["taken"] / r["size"]) if r["size"] else 0
    got = Counter(r["doc_id"] for r in mixed.collect())
    assert mixed.columns == COLUMNS and abs(sum(got.values()) - sum(copies.values())) <= 3
    out = p.encode(spark, mixed, str(tmp_path)).collect()
    library = Tokenizer.from_file(bpe.default_vocabulary())
    source = texts(mixed)
    assert len(out) == sum(source.values())
    want = Counter((i, tuple(library.encode(t, add_special_tokens=False).ids)) for (i, t), n in source.items() for _ in range(n))
    assert Counter((r["doc_id"], tuple(r["token_ids"])) for r in out) == want
    assert all(r["decoded"] == library.decode(r["token_ids"], skip_special_tokens=False) and r["n_tokens"] == len(r["token_ids"]) for r in out)


def test_run_whole(spark):
    out = p.run(spark, "/root/testdata/sf0.001")
    assert out.count() > 50 and {"token_ids", "decoded", "n_tokens"} <= set(out.columns)
