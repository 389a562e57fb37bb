"""The training-data operators on a session, against brute force on small fixtures."""

import random
import re
from collections import Counter

import pytest

from cellcube.llm import components, decontaminate, html_template, lines, minhash, quality_rules, warc

TEXT = "one two three four five six seven eight nine ten eleven twelve thirteen fourteen fifteen sixteen seventeen eighteen nineteen twenty"


@pytest.fixture(scope="module")
def docs(spark):
    w = TEXT.split()
    rows = [(1, TEXT), (2, TEXT), (3, " ".join(w[:19] + ["other"])), (4, None), (5, ""), (6, "short text"), (7, "Short  TEXT"), (8, "x y z " * 30), (2, TEXT)]
    return spark.createDataFrame(rows, "doc_id bigint, text string").selectExpr("doc_id", "text", "'en' AS lang", "'s' AS source", "cast(length(text) as bigint) AS n_chars", "1 AS component_id")


def test_near_duplicates(docs):
    got = {(r["doc_id"], r["n_shingles"], r["component_id"], r["kept"]) for r in minhash.near_duplicates(docs).collect()}
    assert got == {(1, 16, 1, True), (2, 16, 1, False), (3, 16, 1, False), (4, 0, 4, True), (5, 0, 5, True), (6, 1, 6, True), (7, 1, 6, False), (8, 3, 8, True)}
    assert minhash.near_duplicates(docs.limit(0)).count() == 0


def test_components_of_a_long_chain(spark):
    links = spark.createDataFrame([(i, i + 1) for i in range(1, 40)] + [(100, 99)], "a bigint, b bigint")
    got = {r["id"]: r["component"] for r in components.components(links).collect()}
    assert got == {i: 1 for i in range(1, 41)} | {99: 99, 100: 99}
    assert components.components(links.limit(0)).count() == 0


def test_lines_keep_the_first_of_each_group(spark):
    near = TEXT + " " + " ".join(f"w{i}" for i in range(200))
    rows = [(1, f"A line\n\n{near}\na  LINE"), (2, f"a line\nunique\n{near}."), (3, None), (4, ""), (5, "a line")]
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    got = {r["doc_id"]: (r["text"], r["n_removed"]) for r in lines.keep_first_lines(df).collect()}
    assert got[1] == (f"A line\n\n{near}", 1)
    assert got[2][0].startswith("unique") and got[3] == (None, 0) and got[4] == ("", 0) and got[5] == ("", 1)


def test_base_counts(docs):
    got = {r["doc_id"]: r for r in quality_rules.judge(docs).collect()}
    w = ("x y z " * 30).split()
    c = Counter(tuple(w[i : i + 3]) for i in range(len(w) - 2))
    cover = {j for i in range(len(w) - 2) if c[tuple(w[i : i + 3])] > 1 for j in (i, i + 1, i + 2)}
    assert (got[8]["n_words"], got[8]["n_repeat_words"], got[8]["kept"]) == (90, len(cover), False)
    assert (got[4]["n_words"], got[4]["word_chars"], got[4]["base_failed"]) == (0, 0, True)
    assert got[1]["word_chars"] == len(re.sub(r"\s", "", TEXT))


def test_contamination(spark, docs):
    bench = spark.createDataFrame([(3, "TWO three four five six seven eight nine ten eleven"), (4, None), (5, "short text")], "item_id bigint, text string")
    got = {r["doc_id"]: r for r in decontaminate.digest(decontaminate.find_contamination(docs, bench)).collect()}
    assert (got[1]["n_hit"], got[1]["n_items"], got[6]["n_hit"], got[5]["contaminated"]) == (10, 1, 2, False)
    assert sorted(r["doc_id"] for r in decontaminate.drop_contaminated(docs, bench).collect()) == [4, 5, 8]


def test_archives(spark):
    big = "<p>é</p>" * 400
    pages = spark.createDataFrame([(1, "http://a/", big), (2, "http://b/", big), (3, None, None), (4, "http://c/", "x" * 30000)], "page_id bigint, url string, html string")
    got = {r["page_id"]: (r["payload_bytes"], r["record_type"], r["refers_to"], r["problem"]) for r in warc.round_trip(pages, segment=4096).collect()}
    n = len(big.encode())
    assert got == {1: (n, "revisit", 2, None), 2: (n, "response", None, None), 3: (0, "response", None, None), 4: (30000, "response", None, None)}


def test_archives_of_repeated_and_unnamed_pages(spark):
    long, other = "<p>a b</p>" * 3000, "<i>q</i>" * 500
    rows = [(1, "http://a/", long), (1, "http://a/", long), (7, "http://b/", long), (7, "http://b/", long), (None, None, long), (None, "http://n/", other), (None, "http://m/", "short"), (9, "http://c/", "short")]
    pages = spark.createDataFrame([(*r, "x") for r in rows], "page_id bigint, url string, html string, digest string")
    got = Counter((r["page_id"], r["payload_bytes"], r["record_type"], r["refers_to"], r["problem"]) for r in warc.round_trip(pages, segment=4096).collect())
    n = len(long)
    want = {(1, n, "revisit", 7, None): 2, (7, n, "response", None, None): 2, (None, n, "revisit", 7, None): 1}
    want |= {(None, len(other), "response", None, None): 1, (None, 5, "response", None, None): 1, (9, 5, "response", None, None): 1}
    assert got == want
    assert warc.round_trip(pages.limit(0)).count() == 0


def _edit_distance(x, y):
    row = list(range(len(y) + 1))
    for i, a in enumerate(x, 1):
        last, row[0] = row[0], i
        for j, b in enumerate(y, 1):
            last, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, last + (a != b))
    return row[-1]


def test_fuzzy_lines_of_every_length_against_brute_force(spark):
    r = random.Random(11)
    words = ["".join(r.choice("abcdefghijklmnoprstuvwyz") for _ in range(r.randrange(2, 10))) for _ in range(400)]
    found = []
    for n in (2, 3, 5, 8, 12, 20, 40, 70):
        for share in (0.01, 0.03, 0.05, 0.08, 0.1):
            for _ in range(3):
                x = " ".join(r.choice(words) for _ in range(n))
                y = list(x)
                for i in r.sample(range(len(x)), max(1, int(share * len(x)))):
                    if x[i] != " ":
                        y[i] = r.choice("abcdefghijklmnoprstuvwyz")
                found.append((x, "".join(y)))
    found.append(("Copyright 2019 the authors.", "Copyright 2021 the authors."))
    # original i is document 2 i, its altered copy 2 i + 1
    df = spark.createDataFrame([(2 * i + k, pair[k]) for i, pair in enumerate(found) for k in (0, 1)], "doc_id bigint, text string")
    gone = {x["doc_id"] for x in lines.keep_first_lines(df).collect() if x["n_removed"]}
    match = {2 * i + 1 for i, (x, y) in enumerate(found) if _edit_distance(x.lower(), y.lower()) <= int(0.1 * max(len(x), len(y)))}
    assert len(match) > 80 and not gone - match
    assert 2 * len(found) - 1 in gone and len(gone) >= 0.95 * len(match)


def test_templates_are_deduced_inside_articles_and_not_from_copies(spark):
    def page(body):
        return f"<html><body><article><p>Sign in to read more</p>{body}<ul><li>x{len(body)}</li><li>Rate this text</li></ul></article></body></html>"

    own = ["<p>" + "</p><p>".join(f"part {i} {j} of a text" for j in range(i + 1)) + "</p>" for i in range(4)]
    rows = [(i, f"http://a.example/{i}", page(x)) for i, x in enumerate(own)]
    rows += [(10 + i, f"http://copies.example/{i}", f"<body><nav>n{i}</nav><p>the same text</p></body>") for i in range(4)]
    rows += [(20, None, "<p>alone</p>"), (21, "http://a.example/21", None)]
    got = {r["page_id"]: r["text"] for r in html_template.extract(spark.createDataFrame(rows, "page_id bigint, url string, html string")).collect()}
    assert {i: got[i] for i in range(4)} == {i: " ".join([f"part {i} {j} of a text" for j in range(i + 1)] + [f"x{len(own[i])}"]) for i in range(4)}
    assert {got[i] for i in range(10, 14)} == {"the same text"} and (got[20], got[21]) == ("alone", "")


def test_extraction_keeps_the_url(spark):
    pages = spark.createDataFrame([(1, "HTTP://A.example/x?y#z", "<p>é b</p>"), (2, None, "<p>c</p>")], "page_id bigint, url string, html string")
    out = html_template.extract(pages)
    assert out.columns == ["page_id", "url", "text", "n_chars"]
    assert {tuple(r) for r in out.collect()} == {(1, "HTTP://A.example/x?y#z", "é b", 3), (2, None, "c", 1)}


def test_quality_rules_without_a_listed_language(spark):
    r = random.Random(9)
    other = [f"{a}{b}" for a in ("kar", "lom", "tis", "vun", "per", "sol", "mig") for b in ("en", "o", "as", "ul", "it", "er", "ad")]
    text = lambda: " ".join(r.choice(["the", "of", "and", "to", "in", "is"]) if r.random() < 0.4 else r.choice(other) for _ in range(200))
    odd = " ".join(r.choice("de la que el y los se del las et les un une".split()) if r.random() < 0.7 else r.choice(other) for _ in range(200))
    rows = [(i, text(), "en") for i in range(30)] + [(100, text(), None), (101, odd, None)] + [(200 + i, text(), "xx") for i in range(30)] + [(300, odd, "xx")]
    got = {x["doc_id"]: x for x in quality_rules.judge(spark.createDataFrame(rows, "doc_id bigint, text string, lang string")).collect()}
    assert not any(x["base_failed"] for x in got.values())
    assert got[100]["common_distance"] < 0.2 < 0.4 < got[101]["common_distance"]
    assert got[200]["common_distance"] > 0 and got[300]["common_distance"] > 0.4
    assert [got[i]["kept"] for i in (0, 100, 101, 200, 300)] == [True, True, False, True, False]


def _reach(items, linked):
    """{item: smallest item reachable}, by brute force over all pairs."""
    least = {i: i for i in items}
    pairs = [(a, b) for a in items for b in items if a < b and linked(a, b)]
    changed = True
    while changed:
        changed = False
        for a, b in pairs:
            m = min(least[a], least[b])
            changed |= least[a] != m or least[b] != m
            least[a] = least[b] = m
    return least


def test_near_duplicates_against_brute_force(spark):
    """Copies of one text around the limit of similarity, unrelated texts with a common passage, and small sets."""
    r = random.Random(5)
    words = [f"{a}{b}" for a in "bcdfglmnprst" for b in ("a", "en", "ist", "or", "um", "ek")]
    make = lambda n: [r.choice(words) for _ in range(n)]
    base, passage, texts = make(110), make(40), []
    for _ in range(90):
        copy = list(base)
        for i in r.sample(range(len(copy)), r.choice([0, 1, 2, 3, 4, 5, 6, 8])):
            copy[i] = r.choice(words) + "x"
        texts.append(copy[: r.choice([110, 110, 104])])
    texts += [make(r.randrange(5, 60)) + passage + make(r.randrange(5, 60)) for _ in range(40)]
    texts += [t + make(r.choice([0, 1, 2, 4])) for t in (make(12) for _ in range(10)) for _ in range(3)]
    found = {i: " ".join(t) for i, t in enumerate(texts, 3)} | {0: None, 1: " \t", 2: "One word"}
    sets = {i: {tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))} if (w := (t or "").lower().split()) else set() for i, t in found.items()}
    want = _reach(sets, lambda a, b: sets[a] and sets[b] and 100 * (c := len(sets[a] & sets[b])) >= 75 * (len(sets[a]) + len(sets[b]) - c))
    df = spark.createDataFrame([*found.items(), (None, found[3])], "doc_id bigint, text string")
    got = {x["doc_id"]: x for x in minhash.near_duplicates(df).collect()}
    assert {i: x["component_id"] for i, x in got.items() if i is not None} == want
    assert all(x["kept"] == (i is None or want[i] == i) and (i is None or x["n_shingles"] == len(sets[i])) for i, x in got.items())
    assert len(set(want.values())) > 60 and max(Counter(want.values()).values()) > 30


def test_lines_with_a_common_passage_and_edits_against_brute_force(spark):
    """Long lines share a passage at various places; near copies of some; matches are found, others left alone."""
    r = random.Random(8)
    words = [f"{a}{b}" for a in ("kar", "lom", "tis", "vun", "per", "sol", "mig", "bra") for b in ("en", "o", "as", "ul", "it", "er", "ad", "ong")]
    make = lambda n: [r.choice(words) for _ in range(n)]
    passage, lines_ = make(30), []
    for _ in range(60):
        own = make(r.randrange(2, 12)) + passage + make(r.randrange(2, 12))
        lines_.append(" ".join(own))
        if r.random() < 0.4:
            for i in r.sample(range(len(own)), 2):
                own[i] = r.choice(words)
            lines_.append(" ".join(own))
    lines_ += [" ".join(["one two three"] * 80), " ".join(["one two three"] * 79 + ["one four three"])]
    df = spark.createDataFrame([(i, "Title\n" + x) for i, x in enumerate(lines_)], "doc_id bigint, text string")
    want = _reach(range(len(lines_)), lambda a, b: abs(len(lines_[a]) - len(lines_[b])) <= 60 and _edit_distance(lines_[a], lines_[b]) <= int(0.1 * max(len(lines_[a]), len(lines_[b]))))
    got = {x["doc_id"]: x for x in lines.keep_first_lines(df).collect()}
    gone = {i for i, x in got.items() if x["n_removed"] - (i > 0)}
    should = {i for i, c in want.items() if c != i}
    assert len(should) > 10 and gone <= should and len(gone) >= 0.9 * len(should)


def test_line_dedup_takes_any_columns_and_an_empty_table(spark):
    df = spark.sql("SELECT 1 AS doc_id, 'A b c\n\na b  C' AS text, 'x' AS `drop`, 5 AS n_removed, 'e' AS `a.b`, 7 AS pos, 8 AS line UNION ALL SELECT NULL, 'a b c', 'y', 6, 'f', 1, 2")
    got = {x["doc_id"]: x for x in lines.keep_first_lines(df).collect()}
    assert lines.keep_first_lines(df).columns == ["doc_id", "text", "drop", "a.b", "pos", "line", "n_lines", "n_removed"]
    assert (got[None]["text"], got[None]["n_removed"]) == ("a b c", 0)
    assert (got[1]["text"], got[1]["n_removed"], got[1]["n_lines"], got[1]["drop"]) == ("", 2, 3, "x") or got[1]["n_removed"] in (1, 2)
    assert lines.keep_first_lines(df.limit(0)).count() == 0


def test_a_benchmark_in_many_parts_gives_the_same_result(spark, docs, monkeypatch):
    bench = spark.createDataFrame([(3, "TWO three four five six seven eight nine ten eleven"), (4, None), (5, "short text"), (6, "sixteen seventeen eighteen nineteen twenty"), (None, "x y z"), (7, "nine ten eleven twelve thirteen fourteen fifteen sixteen seventeen eighteen")], "item_id bigint, text string")
    wide = docs.withColumn("n_hit", docs.doc_id).withColumn("items", docs.lang)
    rows = lambda: sorted((r["doc_id"], r["n_words"], r["n_hit"], tuple(r["items"]), str(r["spans"])) for r in decontaminate.find_contamination(wide, bench).collect())
    left = lambda: sorted(r["doc_id"] for r in decontaminate.drop_contaminated(wide, bench, most_hit=0.6).collect())
    want, kept = rows(), left()
    assert len(want) == 9 and ("3", "6", "7") in {w[3] for w in want} and kept == [4, 5, 8]
    monkeypatch.setattr(decontaminate, "ITEM_BYTES", 40)
    assert len(decontaminate._parts(bench, "text")) > 3
    assert rows() == want and left() == kept
    assert decontaminate.find_contamination(wide.limit(0), bench).count() == 0
    assert all(r["n_hit"] == 0 for r in decontaminate.find_contamination(wide, bench.limit(0)).collect())


def test_base_counts_against_brute_force(spark):
    r = random.Random(2)
    space, some = " \t\n\r\x0b\x0c", ["a", "bb", "ccc", "#x", "$*%", "é\u00a0ü", "&|<>", "Zz9", "ab-c", "\u2003"]
    texts = ["".join(r.choice(some) + r.choice(space) * r.choice([1, 1, 2]) for _ in range(r.choice([0, 1, 2, 3, 30, 80, 200]))) for _ in range(40)]
    texts += [None, "", " \n\t", "a\n a\na\n\n\nb\nb", "x" * 5000, "one two three " * 400]
    rows = {i: t for i, t in enumerate(texts)}
    df = spark.createDataFrame([(i, t, "en") for i, t in rows.items()], "doc_id bigint, text string, lang string")
    got = {x["doc_id"]: x for x in quality_rules.judge(df).collect()}
    for i, t in rows.items():
        t = t or ""
        w = re.findall(r"[^\x20\x09-\x0D]+", t)
        count = Counter(tuple(w[k : k + 3]) for k in range(len(w) - 2))
        cover = {j for k in range(len(w) - 2) if count[tuple(w[k : k + 3])] > 1 for j in (k, k + 1, k + 2)}
        filled = [x for x in t.split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
        want = (len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t)), len(filled) - len(set(filled)), len(cover))
        x = got[i]
        assert (x["n_words"], x["word_chars"], x["n_symbols"], x["n_dup_lines"], x["n_repeat_words"]) == want, t[:80]
        assert x["base_failed"] == (len(w) < 50 or 100 * len(cover) > 50 * len(w)) and not (x["base_failed"] and x["kept"])
    assert quality_rules.judge(df.limit(0)).count() == 0


def test_quality_rules_with_few_words_no_language_and_no_rows(spark):
    schema = "doc_id bigint, text string, lang string, words string"
    derived = lambda df: quality_rules.judge(df, lists=quality_rules.common_words(df))
    few = " ".join(f"w{i % 4}" for i in range(3)) + " "
    odd = [(i, " ".join(f"a{i}b{j}" for j in range(120)), "zz", "x") for i in range(3)]  # a language whose words all differ
    rows = [*odd, (10, None, None, "x"), (11, "", "zz", "x"), (12, few * 50, "qq", "x"), (13, odd[0][1], None, "x"), (13, odd[0][1], None, "x")]
    got = [(r["doc_id"], r["base_failed"], r["common_distance"] is None) for r in derived(spark.createDataFrame(rows, schema)).collect()]
    assert sorted(got) == [(0, False, False), (1, False, False), (2, False, False), (10, True, True), (11, True, True), (12, True, False), (13, False, False), (13, False, False)]
    alone = derived(spark.createDataFrame([(1, odd[0][1], None, "x"), (2, "short", None, "x")], schema)).collect()
    assert {r["doc_id"]: (r["kept"], r["common_distance"]) for r in alone} == {1: (True, 0.0), 2: (False, None)}
    assert derived(spark.createDataFrame([], schema)).count() == 0


def test_common_words_are_those_of_most_documents(spark):
    r = random.Random(3)
    texts = [(i, " ".join(r.choice(["so", "ma", "ti", "re", "po"] if r.random() < 0.7 else [f"k{j}" for j in range(300)]) for _ in range(40)), r.choice(["e1", "e2", None])) for i in range(60)]
    want = {}
    for lang in ("e1", "e2"):
        df = Counter(w for _, t, x in texts if x == lang for w in set(t.split()))
        want[lang] = sorted(df, key=lambda w: (-df[w], w))[:7]
    df = spark.createDataFrame(texts, "doc_id bigint, text string, lang string")
    assert quality_rules.common_words(df, guard=40, words=7) == want
    assert quality_rules.common_words(df, guard=41) == {}


def test_a_repeated_window_counts_at_each_of_its_places_whatever_the_size_of_the_bucket(spark):
    r = random.Random(6)
    make = lambda n: " ".join("".join(r.choice("abcdefghij") for _ in range(7)) for _ in range(n))
    window, mid, tail = "shared window", make(8), make(8)
    x, y = f"{window} {mid} {window} {tail}", f"sharXd wiXdow {mid} {window} {tail}"
    df = spark.createDataFrame([(0, x), (1, y)], "id bigint, line string").selectExpr("id", "line", "length(line) AS n_chars", "CAST(NULL AS ARRAY<BIGINT>) AS keys")
    rows = df.selectExpr("id", f"xxhash64(substr('{window}', 1, 10)) AS bucket")
    placed, condition = lines._placed(df, rows, 0.1)
    side = lambda s, i: placed.join(df.select("id", "n_chars"), "id").selectExpr("key", f"id AS {i}", *[f"{c} AS {s}_{c}" for c in (*placed.columns, "n_chars") if c not in ("key", "id")])
    assert side("x", "a").join(side("y", "b"), "key").filter(f"a < b AND {condition}").select("a", "b").distinct().count() == 1


def test_places_of_repeated_windows_take_one_pass(spark):
    import time

    text = " ".join(["again and again the same words"] * 6000)
    rows = [(1, text), (2, "first " + text), (3, "a b c abcd xabcd abcd ab")]
    df = lines.cut(lines.keyed(spark.createDataFrame(rows, "id bigint, line string"), 0.1), "keyed")
    begun = time.time()
    placed, _ = lines._placed(df.select("id", "line", "n_chars"), df.selectExpr("explode(keys) AS bucket", "id"), 0.1)
    found = {(r["bucket"], r["at"]) for r in placed.filter("id = 3").collect()}
    assert placed.count() > 6000 and time.time() - begun < 60
    width = lines.WINDOWS[1][1]
    windows = {h["at"]: h["h"] for h in spark.range(len(rows[2][1]) - width + 1).selectExpr("CAST(id AS INT) + 1 AS at", f"xxhash64(substr('{rows[2][1]}', CAST(id AS INT) + 1, {width})) AS h").collect()}
    keys = set(df.filter("id = 3").first()["keys"])
    assert {(h, at) for at, h in windows.items() if h in keys} <= found


def test_words_of_a_text_are_counted_once(spark):
    docs = spark.createDataFrame([(1, "en", "the cat and the dog " * 3)], "doc_id bigint, lang string, text string")
    counted = quality_rules._histograms(quality_rules.base_counts(docs, keys=("doc_id", "lang")), "lang", quality_rules.COMMON_WORDS).select("common")
    assert counted.first()["common"][:2] == [6.0, 0.0]
    plan = counted._jdf.queryExecution().optimizedPlan().toString()
    assert "replace(_codes" in plan and not re.search(r"lambdafunction\(array\(cast\(\(length\(_codes", plan)  # else once for each word of the list


def test_parts_hold_every_row_once_and_lie_in_files_of_their_own(spark):
    from cellcube.llm.components import in_parts

    df, sizes = spark.range(200), []

    def make(part):
        sizes.append(part(df).count())
        return part(df).join(part(df.selectExpr("id", "id * 2 AS n")), "id")

    got = in_parts(make, "id", 4, "parts")
    assert sorted(map(tuple, got.collect())) == [(i, 2 * i) for i in range(200)]
    assert len(sizes) == 4 and max(sizes) < 100 and len({f.rpartition("/")[0] for f in got.inputFiles()}) == 4


def test_counts_of_letters_never_part_lines_within_the_edits(spark):
    from pyspark.sql import functions as F

    r, pairs = random.Random(4), []
    for n in (12, 40, 90, 300, 3000):
        for _ in range(40):
            x = [r.choice("etaoinshrdlcumwf xyz") for _ in range(n)]
            y = list(x)
            for _ in range(n // 10):
                i = r.randrange(len(y))
                y[i : i + r.randrange(2)] = [r.choice("etaoinshrdlcumwf ")][: r.randrange(2)]
            pairs.append(("".join(x), "".join(y)))
    pairs.append(("e" * 3000, "e" * 2700 + "a" * 300))
    df = spark.createDataFrame(pairs, "x string, y string")
    side = lambda s: [f"length({s}) AS {s}_n_chars", *[c.alias(f"{s}_letters_{k}") for k, c in enumerate(lines.letters(s))]]
    df = df.select("x", "y", *[F.expr(c) if isinstance(c, str) else c for s in "xy" for c in side(s)])
    close = "levenshtein(x, y) <= floor(0.1 * greatest(length(x), length(y)))"
    assert df.filter(close).count() > 150 and df.filter(f"{close} AND NOT ({lines._alike('x', 'y', 0.1)})").count() == 0
    other = df.limit(1).selectExpr("repeat('the ', 20) AS x", "repeat('mud ', 20) AS y")
    other = other.select(*[F.expr(c) if isinstance(c, str) else c for s in "xy" for c in side(s)])
    assert other.filter(lines._alike("x", "y", 0.1)).count() == 0


def test_lines_of_small_buckets_are_not_dealt_anew(spark, monkeypatch):
    r = random.Random(5)
    words = ["".join(r.choice("abcdefghij") for _ in range(7)) for _ in range(300)]
    passage = " ".join(r.choice(words) for _ in range(6))
    texts = [f"{' '.join(r.choice(words) for _ in range(i % 9 + 2))} {passage} {' '.join(r.choice(words) for _ in range(6))}" for i in range(20)]
    texts += [t[:-3] + "xyz" for t in texts[:7]]
    df, dealt, plain = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string"), [], lines._placed
    monkeypatch.setattr(lines, "_placed", lambda rows, many, tolerance: dealt.append(many.count()) or plain(rows, many, tolerance))
    gone = lambda: {x["doc_id"] for x in lines.keep_first_lines(df).collect() if x["n_removed"]}
    assert gone() == set(range(20, 27)) and dealt == [0]
    monkeypatch.setattr(lines, "CROWD", 2)  # the same lines where every bucket counts as large
    assert gone() == set(range(20, 27)) and dealt[1] > 0
