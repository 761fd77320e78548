"""The pipeline's stages against brute force."""

import hashlib
from array import array

from clustertune import _tokenizer_assets as P

import corpus_pipeline
from clustertune.llm import byte_bpe, quality_rules
from tests.llm.test_text import brute_components, brute_quality, docs, near_copies


def test_run(spark, tmp_path):
    import tiktoken

    bench = "alpha beta gamma delta epsilon zeta eta theta iota kappa lambda"
    values = near_copies(5) + ["too short", "clean " + " ".join(f"z{i}" for i in range(40)), "leak " + bench + " " + " ".join(f"y{i}" for i in range(30)), None]
    spark.createDataFrame([(i, t, "en", "s", None) for i, t in enumerate(values)], "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(1, bench)], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    kept = []
    for i, t in enumerate(values):
        n, chars, symbols, dup, rep = brute_quality(t)
        lines = len([x for x in (t or "").split("\n") if x.strip()])
        if not (n < 10 or 100 * rep > 20 * n or 100 * symbols > 25 * chars or 100 * dup > 60 * lines or chars > 60 * n or chars < 2 * n):
            kept.append(i)
    label = brute_components([values[i] for i in kept])[1]
    kept = [i for at, i in enumerate(kept) if label[at] == at and bench not in values[i]]
    enc = tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=byte_bpe.read_ranks(P.path("byte_bpe_multi_50k.tiktoken")), special_tokens={})
    got = {r["doc_id"]: r for r in corpus_pipeline.run(spark, str(tmp_path)).collect()}
    assert sorted(got) == kept
    for i in kept:
        ids = array("I", enc.encode_ordinary(values[i]))
        assert got[i]["n_tokens"] == len(ids) and got[i]["ids_sha256"] == hashlib.sha256(ids.tobytes()).hexdigest()


def test_stages_keep_columns(spark):
    d = docs(spark, ["a b"]).select("doc_id", "text", "lang", "source", "n_chars")
    assert quality_rules.apply_policy(d).columns == d.columns
    assert len(corpus_pipeline.STAGES) == 5
