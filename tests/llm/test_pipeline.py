"""The pipeline against its operators one after another, brute force over its decisions, and odd rows in every stage."""

import hashlib
import random
import re
import shutil

from slabwave import _tokenizer_assets
import pytest
from conftest import SF
from tokenizers import Tokenizer

import corpus_pipeline
from slabwave.llm import pareto_mix, queries, toxicity


def test_run_and_stages(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    names = [n for n, _ in corpus_pipeline.STAGES]
    assert names == ["toxicity", "exact_dedup", "simhash", "mix", "bpe"]
    now = docs
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, now, SF).cache()
        if name != "bpe":
            assert out.columns == docs.columns
            if name != "mix":
                assert out.count() <= now.count() and out.exceptAll(now).count() == 0
        now = out
    assert now.count() > 0
    assert sorted(map(tuple, corpus_pipeline.run(spark, SF).collect())) == sorted(map(tuple, now.collect()))


def test_every_operator_has_a_query():
    assert [sum(q.startswith(f"op{n}_") for q in queries.QUERIES) for n in range(1, 11)] == [1] * 10


SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, _key int, gone boolean, copies int, score double"


def write(spark, folder, rows, labels):
    spark.createDataFrame([(*r, 1, True, 2, 0.5) for r in rows], SCHEMA).write.parquet(f"{folder}/documents.parquet")
    spark.createDataFrame(labels, "doc_id long, quality int, toxic int").write.parquet(f"{folder}/labels.parquet")
    return str(folder)


@pytest.fixture(scope="module")
def odd(spark, tmp_path_factory):
    """Nulls in every column, empty and long texts, copies, repeated rows, names that stages use inside."""
    r = random.Random(17)
    word = lambda: "".join(r.choice("abcdefghij") for _ in range(5))
    rows = []
    for i in range(60):
        text = " ".join(word() for _ in range(r.randint(5, 60)))
        rows.append((i, text + (" blorgh" if i % 4 == 0 else ""), "en", f"s{i % 3}", len(text)))
    rows += [(100, None, None, None, None), (101, "", "en", "s0", 0), (102, " \n ", "en", None, 3), (103, "long word " * 30_000, "de", "s1", 5)]
    rows += [(104, rows[1][1].replace(" ", "  "), "en", "s1", 1), (105, rows[2][1].upper(), "en", "s2", 1), (None, "without an id", "en", "s1", 9), rows[5], rows[5]]
    labels = [(i, 1, int(i % 4 == 0)) for i in range(60)] + [(None, 1, 1), (7, None, None), (999, 0, 1)]
    return write(spark, tmp_path_factory.mktemp("odd"), rows, labels), rows


def test_run_against_brute_force(spark, odd):
    """Every decision by plain Python, but for the classifier's scores and the mix's copies, which the operators' own tests hold."""
    folder, rows = odd
    docs = spark.read.parquet(f"{folder}/documents.parquet")
    model = toxicity.train(docs, spark.read.parquet(f"{folder}/labels.parquet"))
    left = [x for x in rows if model.score(x[1]) < 0.3]
    least, seen = {}, set()
    for i, t, *_ in left:
        n = re.sub("[ \t-\r]+", " ", t or "")
        least[n] = min(least.get(n, 1 << 60), 1 << 60 if i is None else i)
    kept = []
    for x in left:
        n = re.sub("[ \t-\r]+", " ", x[1] or "")
        if (1 << 60 if x[0] is None else x[0]) == least[n] and (x[0], x[1]) not in seen:
            seen.add((x[0], x[1]))
            kept.append(x)
    from test_operators import plain_components, plain_fingerprint

    fp = {x[0]: plain_fingerprint(x[1]) for x in kept if x[0] is not None}
    root = plain_components(fp, 2)
    kept = [x for x in kept if x[0] is None or root[x[0]] == x[0]]
    frame = spark.createDataFrame([(*x, 1, True, 2, 0.5) for x in kept], SCHEMA)
    copies = {x["doc_id"]: x["copies"] for x in pareto_mix.mix_counts(frame).collect()}
    tok = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    tok.no_truncation()
    tok.no_padding()
    want = []
    for x in kept:
        ids = tok.encode(x[1] or "", add_special_tokens=False).ids
        want += [(x[0] or -1, len(ids), hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest())] * copies[x[0]]
    got = [(x["doc_id"] or -1, x["n_tokens"], x["ids_sha256"]) for x in corpus_pipeline.run(spark, folder).collect()]
    assert sorted(got) == sorted(want) and len(got) > 20


def test_stages_on_odd_rows_and_on_none(spark, odd, tmp_path):
    folder, _ = odd
    none = write(spark, tmp_path / "none", [], [])
    for place in (folder, none):
        now = spark.read.parquet(f"{place}/documents.parquet")
        for k, (name, stage) in enumerate(corpus_pipeline.STAGES):
            out = stage(spark, now, place)
            if name != "bpe":
                assert out.columns == now.columns
            out.write.parquet(f"{tmp_path}/{place == none}-{k}")
            now = spark.read.parquet(f"{tmp_path}/{place == none}-{k}")
            assert (now.count() == 0) == (place == none)
    shutil.rmtree(none)
