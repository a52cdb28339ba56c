"""The pipeline's stages one after another, each against a plain version on its own input."""

import collections
import os
import random

import pytest

pytest.importorskip("trifactor.llm")
corpus_pipeline = pytest.importorskip("corpus_pipeline")
from test_documents import WORDS, brute_components, brute_lines, prose, shingles  # noqa: E402

from trifactor.llm import bpe, mixing, quality_rules  # noqa: E402


@pytest.fixture(scope="module")
def folder(spark, tmp_path_factory):
    r = random.Random(21)
    base = [prose(r, 90) for _ in range(40)]
    texts = [*base, base[0], base[1] + " end", base[2], "\n".join([base[3], base[4]]), " ".join(w + "%%%" for w in base[5].split()), "short", None, ""]
    rows = [(k, t, "en", f"s{k % 3}", len(t or "")) for k, t in enumerate(texts)]
    path = str(tmp_path_factory.mktemp("sf"))
    spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").coalesce(2).write.parquet(os.path.join(path, "documents.parquet"))
    labels = [(k, 1, 0) for k in range(30)]
    spark.createDataFrame(labels, "doc_id long, quality int, toxic int").write.parquet(os.path.join(path, "labels.parquet"))
    return path


def test_stages_against_plain_versions(spark, folder):
    docs = spark.read.parquet(f"{folder}/documents.parquet")
    columns = docs.columns
    quality, lines, near, mixed, encoded = (f for _, f in corpus_pipeline.STAGES)

    rows = sorted(map(tuple, docs.collect()))
    judged = {r.doc_id for r in quality_rules.judge(docs, spark.read.parquet(f"{folder}/labels.parquet")).collect() if r.kept}
    after = quality(spark, docs, folder)
    assert after.columns == columns and {r.doc_id for r in after.collect()} == judged >= set(range(40))

    rows = sorted(map(tuple, after.collect()))
    drop = brute_lines(rows)
    docs, after = after, lines(spark, after, folder)
    want = {}
    for k, t in enumerate(rows):
        text = "\n".join(x for n, x in enumerate(t[1].split("\n")) if n not in drop[k])
        if text.strip():
            want[t[0]] = text
    assert after.columns == columns and {r.doc_id: r.text for r in after.collect()} == want

    rows = sorted(map(tuple, after.collect()))
    after = near(spark, after, folder)
    keep = {i for i, _, c in brute_components(rows) if i == c}
    assert after.columns == columns and sorted(r.doc_id for r in after.collect()) == sorted(keep)

    taken = {r.doc_id: r.taken for r in mixing.mix_report(after).collect()}
    docs, after = after, mixed(spark, after, folder)
    words = collections.Counter()
    for r in after.collect():
        words[r.doc_id] += len(WORDS.findall(r.text))
    assert after.columns == columns and words == collections.Counter({k: v for k, v in taken.items() if v})

    out = encoded(spark, after, folder)
    assert collections.Counter((r.doc_id, r.n_tokens) for r in out.collect()) == collections.Counter((r.doc_id, len(bpe.encode_ids(r.text))) for r in after.collect())


def test_run_applies_all_stages(spark, folder):
    got = corpus_pipeline.run(spark, folder)
    assert got.count() > 0 and {"doc_id", "n_tokens"} <= set(got.columns)
    assert len(corpus_pipeline.STAGES) == 5 and shingles("") == frozenset()
