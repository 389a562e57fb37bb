"""The plain parts of the training-data operators: no Spark session needed."""

import random
import re
from pathlib import Path

import numpy as np
import pytest

from cellcube.llm import decontaminate, html_template, language, minhash, neighbours, subword, toxicity, warc

MODEL = Path("/opt/tokenizers/piece_bpe_32k.model")


def test_shingles_are_the_distinct_five_word_windows():
    r = random.Random(3)
    for _ in range(50):
        words = [r.choice(["a", "bb", "É", "x,", "Y"]) for _ in range(r.randrange(0, 60))]
        text = "".join(w + r.choice([" ", "\n", "\t  "]) for w in words)
        low = [re.sub("[A-Z]", lambda m: m[0].lower(), w) for w in words]
        want = {tuple(low[i : i + 5]) for i in range(max(1, len(low) - 4))} if low else set()
        assert len(minhash.shingles(text)) == len(want)
    assert len(minhash.shingles(None)) == 0


def test_signature_values_estimate_similarity():
    a, b = np.arange(1000, dtype=np.uint64), np.arange(100, 1100, dtype=np.uint64)
    ka, _ = minhash.bands(minhash._mix(a))
    kb, _ = minhash.bands(minhash._mix(b))
    assert len(ka) == 32 and 0 < (ka == kb).sum() < 32


@pytest.mark.skipif(not MODEL.exists(), reason="no tokenizer files")
def test_transducer_equals_the_reference_encoder():
    import sentencepiece

    p = sentencepiece.SentencePieceProcessor(model_file=str(MODEL))
    t = subword.Transducer(subword.Vocabulary.load(str(MODEL)))
    r = random.Random(5)
    for _ in range(1500):
        x = "".join(r.choice("abcdehinorst  éñüß.,!?\n\t0123—中😀()[]<>ABC") for _ in range(r.randrange(0, 40)))
        ids = t.encode(x).tolist()
        assert ids == p.encode(x)
        assert t.decode(ids) == x


def test_hits_cover_overlapping_windows_and_map_back():
    items = {w: ("7",) for w in decontaminate.windows("One two three four five six seven eight nine ten eleven", 10)}
    auto = decontaminate._automaton(items)
    text = "x ONE, two three-four five six seven eight nine ten eleven! y"
    n, ranges, ids = decontaminate.scan(text, auto)
    assert (n, ranges, ids) == (13, [(1, 12)], {"7"})
    (a, b), = decontaminate.char_spans(text, ranges)
    assert text[a:b] == "ONE, two three-four five six seven eight nine ten eleven"
    assert decontaminate.scan(None, auto) == (0, [], set())


def test_records_survive_segments_and_chunks():
    payload = b"WARC/1.1\r\n\r\n" + bytes(range(256)) * 40
    data = b"".join(warc.page_records(5, "http://x/", payload, "d", None, 500))
    rows = list(warc.parse(data))
    assert [r[3] for r in rows] == list(range(1, len(rows) + 1)) and rows[-1][4] == sum(len(r[-1]) for r in rows)
    assert warc.http_payload(b"".join(r[-1] for r in rows)) == payload
    with pytest.raises(ValueError):
        warc.dechunk(b"5\r\nab")


@pytest.mark.parametrize("page, text", [
    (None, ""), ("", ""),
    ("<nav>m</nav><article><h1>A&amp;B</h1><p>one <b>two</b>\n three<br>four</article><footer>f</footer>", "A&B one two three four"),
    ("<main><p>x<p>y<div class='comments'>no</div></main>", "x y"),
    ("<div id=sidebar>s</div><p>body <script>var a='<p>'</script>end", "body end"),
])
def test_main_text(page, text):
    assert html_template.main_text(page) == text


def test_classifiers_separate_small_samples():
    r = random.Random(1)
    words = ["".join(r.choice("aeinorst") for _ in range(6)) for _ in range(60)]
    plain = [" ".join(r.choice(words) for _ in range(60)) for _ in range(80)]
    bad = [f"{t} vilest word {t[:40]} vilest" for t in (" ".join(r.choice(words) for _ in range(60)) for _ in range(80))]
    m = toxicity.fit([(t, 1) for t in bad] + [(t, 0) for t in plain])
    assert m.score(bad).mean() > m.score(plain).mean() + 0.3
    assert len(m.score([None, ""])) == 2 and toxicity.fit([]).score(["x"]).tolist() == [0.0]
    q = neighbours.fit([(t, 1) for t in plain] + [(t.upper() + "!!", 0) for t in plain])
    assert q.score([plain[0]])[0] > 0.8 > 0.2 > q.score([plain[1].upper() + "!!"])[0]
    assert neighbours.fit([]).score(["x", None]).tolist() == [0.5, 0.5]
    lang = language.fit([("der hund und die katze " * 3, "de"), ("the dog and the cat " * 3, "en")] * 4)
    assert lang.predict(["the cat and dog", "die katze", "123", None])[0] == ["en", "de", "und", "und"]


def test_the_toxic_dictionary_is_made_without_the_calibration_half():
    r = random.Random(4)
    words = ["".join(r.choice("aeinorst") for _ in range(7)) for _ in range(400)]
    plain = [" ".join(r.choice(words) for _ in range(40)) for _ in range(80)]
    # every second toxic text calibrates
    bad = [" ".join(r.choice(words) for _ in range(40)) + (" hatefulword" if i % 2 else " vilestword") for i in range(80)]
    m = toxicity.fit([(t, 1) for t in bad] + [(t, 0) for t in plain])
    assert b"vilestword" in m.toxic and b"hatefulword" not in m.toxic
