"""The five stages on a small corpus, each against a plain version of itself."""

import random

import pytest

import corpus_pipeline
from cellcube.llm import decontaminate, toxicity

SPACE = " "


def _words(seed, n):
    r = random.Random(seed)
    some = [f"{a}{b}" for a in ("kar", "lom", "tis", "vun", "per", "sol", "mig", "bra", "dop", "fen") for b in ("en", "o", "as", "ul", "it", "er", "ad", "ong")]
    return [r.choice(some) for _ in range(n)]


@pytest.fixture(scope="module")
def corpus(spark, tmp_path_factory):
    at = tmp_path_factory.mktemp("corpus")
    text = {i: SPACE.join(_words(i, 40)) for i in range(1, 41)}
    text |= {i: SPACE.join(_words(i, 15) + ["stupidhater", "vilescum"] + _words(-i, 15)) for i in range(41, 61)}
    text[61], text[62] = text[1], SPACE.join([*text[2].split()[:-1], "other"])
    text[63] = "A first line of its own here\n" + text[3]
    text[64] = SPACE.join([*_words(64, 10), *_words("bench", 12), *_words(65, 10)])
    text[65], text[66] = None, ""
    rows = [(i, t, "en", "s", len(t or "")) for i, t in text.items()]
    spark.createDataFrame(rows, "doc_id bigint, text string, lang string, source string, n_chars bigint").write.parquet(f"{at}/documents.parquet")
    spark.createDataFrame([(i, 1, int(41 <= i <= 60)) for i in range(1, 61)], "doc_id bigint, quality int, toxic int").write.parquet(f"{at}/labels.parquet")
    spark.createDataFrame([(1, SPACE.join(_words("bench", 12))), (2, None)], "item_id bigint, text string").write.parquet(f"{at}/benchmark.parquet")
    return str(at), text


def test_the_stages_in_order(spark, corpus):
    sf, text = corpus
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    names = [n for n, _ in corpus_pipeline.STAGES]
    assert names == ["toxicity", "line_dedup", "near_dedup", "decontamination", "encoding"]
    stage = dict(corpus_pipeline.STAGES)
    model = toxicity.learn(docs, spark.read.parquet(f"{sf}/labels.parquet"))

    kept = stage["toxicity"](spark, docs, sf)
    assert kept.columns == docs.columns
    got = {r["doc_id"]: r["text"] for r in kept.collect()}
    assert got == {i: t for i, t in text.items() if model.score([t])[0] < 0.3}
    assert not set(got) & set(range(41, 61)) and len(set(got) & set(range(1, 41))) >= 38

    lines = stage["line_dedup"](spark, docs, sf)
    assert lines.columns == docs.columns
    got = {r["doc_id"]: (r["text"], r["n_chars"]) for r in lines.collect()}
    # 61 repeats 1, 62 is one word off 2, 63 ends with 3
    want = {i: (t, len(t or "")) for i, t in text.items()} | {61: ("", 0), 62: ("", 0), 63: ("A first line of its own here", 28)}
    assert got == want

    got = {r["doc_id"] for r in stage["near_dedup"](spark, docs, sf).collect()}
    assert got == set(text) - {61, 62, 63}

    got = {r["doc_id"] for r in stage["decontamination"](spark, docs, sf).collect()}
    windows = decontaminate.windows(text[64], 10) & decontaminate.windows(SPACE.join(_words("bench", 12)), 10)
    assert len(windows) == 3 and got == set(text) - {64}

    whole = {r["doc_id"]: r for r in corpus_pipeline.run(spark, sf).collect()}
    # what repeats is gone as a line by the time near copies are sought
    assert set(whole) == {i for i in text if model.score([text[i]])[0] < 0.3} - {64}
    assert stage["encoding"](spark, docs, sf).count() == len(text)


def test_every_stage_takes_an_empty_table(spark, corpus):
    docs = spark.read.parquet(f"{corpus[0]}/documents.parquet").limit(0)
    for _, stage in corpus_pipeline.STAGES:
        assert stage(spark, docs, corpus[0]).count() == 0
