"""Licences, URL filter, quality rules, toxicity: edge cases and brute force."""

import random
import re

import pytest
from pyspark.sql import functions as F

from silofd.llm import licences, quality, toxicity, urlfilter

ODD = [(1, None), (2, ""), (3, " \n\t "), (4, "x"), (4, "x"), (None, "some words here"), (5, "licensed under CC-BY  4.0\nAll rights\treserved"), (6, "a " * 60000 + "cc by")]


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls, blanks, repeats, a null id, a very long text, and extra columns whose names clash with results."""
    df = spark.createDataFrame(ODD, "doc_id long, text string")
    return df.withColumns({"n_words": F.lit("clash"), "score": F.lit("clash"), "kept": F.lit(0), "_m": F.lit(1), "digest": F.lit(2)})


@pytest.fixture(scope="module")
def empty(odd):
    return odd.limit(0)


def brute_licences(text):
    words = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
    at = [(i, lab) for p, lab in (("cc by", "cc-by"), ("general public license", "gpl"), ("all rights reserved", "reserved")) for i in range(len(words)) if words[i : i + len(p.split())] == p.split()]
    places = [i for i, _ in at]
    return len(words), len(at), min(places, default=None), max(places, default=None), ",".join(sorted({x for _, x in at}))


def test_licences(spark, sf, odd, empty):
    rows = licences.scan(odd).collect()
    assert len(rows) == len(ODD)
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    texts = {r[0]: r[1] for r in docs.select("doc_id", "text").collect()} | {i: t for i, t in ODD if i in (5, 6)}
    got = {r["doc_id"]: r for r in licences.scan(docs).collect()} | {r["doc_id"]: r for r in rows if r["doc_id"] in (5, 6)}
    for i, t in texts.items():
        r = got[i]
        assert (r["n_words"], r["n_base"], r["first_word"], r["last_word"], r["base_labels"]) == brute_licences(t)
        assert 0 <= r["score"] <= 1 and set(filter(None, r["base_labels"].split(","))) <= set(r["labels"].split(","))
    assert licences.scan(empty).count() == 0


def test_overlapping_places():
    r = licences.scan_text("cc by cc BY, cc! by", licences.automaton())
    assert r[:4] == (6, 3, 0, 4)


@pytest.mark.parametrize(
    "expression,ids,level",
    [
        ("MIT", {"mit"}, 1),
        ("MIT OR GPL-3.0-only", {"mit", "gpl-3.0"}, 1),
        ("MIT AND GPL-3.0-or-later", {"mit", "gpl-3.0"}, 3),
        ("GPL-2.0 WITH Classpath-exception-2.0", {"gpl-2.0"}, 2),
        ("MIT AND (GPL-3.0 OR Apache-2.0)", {"mit", "gpl-3.0", "apache-2.0"}, 1),
        ("MIT OR GPL-3.0 AND AGPL-3.0", {"mit", "gpl-3.0", "agpl-3.0"}, 1),
        ("Unknown-1.0", {"unknown-1.0"}, 4),
    ],
)
def test_expressions(expression, ids, level):
    assert licences.evaluate(expression) == (ids, level)


@pytest.mark.parametrize("bad", ["", "MIT OR", "AND MIT", "(MIT", "MIT)", "MIT GPL", "MIT OR OR GPL", "()"])
def test_bad_expressions(bad):
    with pytest.raises(ValueError):
        licences.to_postfix(bad)


def test_tag_lines():
    r = licences.scan_text("x\n# SPDX-License-Identifier: (MIT OR Apache-2.0) AND ISC\n", licences.automaton())
    assert set(r[5].split(",")) == {"mit", "apache-2.0", "isc"} and r[7] == ["(MIT OR Apache-2.0) AND ISC"] and r[8] == 1


RULES = [urlfilter.Rule.parse(*r) for r in (("allow", "org/"), ("block", "example.org/es/"), ("block", "example.org/en/1"), ("allow", "com/fr/"), ("block", "com/de/"), ("block", "a.b.org/"), ("allow", "org/es/x/y"), ("block", "a.org/es/"), ("allow", "b.org/es/x/"))]


def brute_judge(url):
    host = path = ""
    if url and "://" in url:
        rest = re.split(r"[?#]", url.split("://", 1)[1])[0]
        host, path = re.sub("[A-Z]", lambda m: m[0].lower(), re.match("[^/]*", rest)[0]), rest[len(re.match("[^/]*", rest)[0]) :]
    fit = [r for r in RULES if (host == r.host or host.endswith("." + r.host)) and path.startswith(r.path)]
    best = max(fit, key=lambda r: (len(r.host + r.path), len(r.host)), default=None)
    return host, path, best and best.text, best.verdict if best else "allow"


def test_url_filter_in_one_and_in_many_blocks(spark):
    rnd = random.Random(3)
    urls = [None, "", "no scheme/x", "http://", "http://org", "http://org/", "HTTP://WWW.Example.ORG/ES/", "http://xorg/es/", "http://example.org/en/1?x#y", "http://example.org#/es/", "x://y://z", "http://a.org:80/"]
    urls += [f"https://{rnd.choice(['', 'www.', 'a.b.', 'A.'])}{rnd.choice(['example.org', 'org', 'com', 'x.com', 'net', 'Example.com'])}{rnd.choice(['', '/', '/es/', '/es', '/es/x/yz', '/en/12', '/en/', '/fr/a', '/de/b'])}{rnd.choice(['', '?q=://', '#top'])}" for _ in range(150)]
    df = spark.createDataFrame([(i, u) for i, u in enumerate(urls)], "page_id long, url string").withColumn("host", F.lit("clash"))
    got = {r["page_id"]: tuple(r)[1:] for r in urlfilter.judge(df, RULES).collect()}
    assert got == {i: brute_judge(u) for i, u in enumerate(urls)}
    assert got == {r["page_id"]: tuple(r)[1:] for r in urlfilter.judge(df, RULES, block_rules=2).collect()}
    assert urlfilter.judge(df.limit(0), RULES).count() == 0


def test_url_rules_must_agree(spark):
    rules = [urlfilter.Rule.parse("allow", "org/"), urlfilter.Rule.parse("allow", "com/"), urlfilter.Rule.parse("block", "org/")]
    for block_rules in (1, 2, 1000):
        with pytest.raises(ValueError):
            urlfilter.judge(spark.createDataFrame([(1, "http://a")], "page_id long, url string"), rules, block_rules=block_rules)
    same = urlfilter.judge(spark.createDataFrame([(1, "http://a.org/")], "page_id long, url string"), rules[:1] * 3, block_rules=1)
    assert same.first()["rule"] == "org/"


def brute_quality(text):
    text = text or ""
    w = re.findall(r"[^\x20\x09-\x0D]+", text)
    g = [tuple(w[i : i + 3]) for i in range(len(w) - 2)]
    counts = {}
    for x in g:
        counts[x] = counts.get(x, 0) + 1
    covered = {j for i, x in enumerate(g) if counts[x] > 1 for j in (i, i + 1, i + 2)}
    lines = [x for x in text.split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
    return len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", text)), len(lines) - len(set(lines)), len(covered)


def test_quality(spark, sf, odd, empty):
    texts = ["a b c a b c a b", "a a a a", "x\nx\n \nx \nx", "#|<>&%$*", "é è\u00a0ê\u2003f", None, "one", "a b c d\x0ba b\x0cc"]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").union(spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text"))
    got = [(r["text"], (r["n_words"], r["word_chars"], r["n_symbols"], r["n_dup_lines"], r["n_repeat_words"])) for r in quality.measured(docs).select("_in.text", "_m.*").collect()]
    assert all(found == brute_quality(t) for t, found in got)
    assert quality.ledger(odd).count() == len(ODD) and quality.ledger(empty).count() == 0
    kept = quality.kept_rows(odd)
    assert kept.columns == odd.columns and kept.count() == 0
    entries = quality.ledger(docs)
    policy = quality.apply_policy(entries)
    assert kept.schema == odd.schema
    assert {r["doc_id"] for r in policy.where("kept").collect()} == {r["doc_id"] for r in quality.kept_rows(docs).collect()}
    rows = {r["rule"]: r for r in quality.ablation(entries).collect()}
    n = policy.where("kept").count()
    without = quality.mask(tuple(r for r in quality.RULES if r != "too_short"))
    assert rows["too_short"]["kept_without"] == entries.where(F.col("failure_bits").bitwiseAND(without) == 0).count() >= n


def test_quality_plan_has_no_python(spark, sf):
    plan = quality.kept_rows(spark.read.parquet(f"{sf}/documents.parquet"))._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan and "Exchange" not in plan


def distance_at_most_one(a, b):
    if abs(len(a) - len(b)) > 1:
        return False
    if len(a) == len(b):
        return sum(x != y for x, y in zip(a, b, strict=True)) <= 1
    a, b = sorted((a, b), key=len)
    return any(b[:i] + b[i + 1 :] == a for i in range(len(b)))


def test_levenshtein_automaton_is_brute_force():
    rnd = random.Random(5)
    words = ["".join(rnd.choice("abc") for _ in range(rnd.randint(5, 7))) for _ in range(12)]
    entries = [w + "$" for w in words] + ["abca", "bbcc"]
    auto = toxicity.LexiconAutomaton(entries, {w + "$" for w in words})
    for _ in range(4000):
        w = "".join(rnd.choice("abcd") for _ in range(rnd.randint(1, 9)))
        got = auto.match(w)
        if w in words:
            assert got == (w + "$", True)
        elif w[:4] in ("abca", "bbcc"):
            assert got == (w[:4], True)
        else:
            near = [x + "$" for x in words if distance_at_most_one(w, x)]
            assert got == ((min(near), False) if near else None)


def test_context_windows():
    plain, quoted, told, told_quoted = ("you are an idiot today", 'the sign "idiot" stood there', "people said idiot then", 'she said "idiot" and left')
    factor = lambda s: toxicity.context(toxicity.tokens(s), [toxicity.core(t) for t in toxicity.tokens(s)].index("idiot"))
    assert factor(plain) > 1 > factor(told) > factor(quoted) > factor(told_quoted)


def test_toxicity_learns(spark, odd, empty):
    rnd = random.Random(7)
    nice, rude = [f"word{i}" for i in range(200)], ["grunkle", "blorpish", "snarfle"]
    rows, marks = [], []
    for i in range(900):
        toxic = i % 6 == 0
        text = [rnd.choice(nice) for _ in range(40)]
        if toxic:
            for w in rnd.sample(rude, 2):
                text.insert(rnd.randrange(40), w)
        rows.append((i, " ".join(text)))
        marks.append((i, 1, int(toxic)))
    docs, labels = spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame(marks, "doc_id long, quality int, toxic int")
    model = toxicity.fit(docs, labels)
    assert {"grunkle$", "blorpish$", "snarfle$"} <= set(model.weights)
    got = {r["doc_id"]: r["score"] for r in toxicity.score(docs, model).collect()}
    held = [i for i, _, t in marks if toxicity.zlib.crc32(str(i).encode()) % 5 == 0]
    assert all((got[i] >= 0.5) == bool(marks[i][2]) for i in held)
    bent = spark.createDataFrame([(1, "what a grunkel snarffle blorpisch"), (2, "a garden")], "doc_id long, text string")
    s = {r["doc_id"]: r["score"] for r in toxicity.score(bent, model).collect()}
    assert s[1] > s[2]
    assert toxicity.score(odd, model).count() == len(ODD) and toxicity.score(empty, model).count() == 0
    clean = toxicity.clean_rows(odd, model)
    assert clean.columns == odd.columns and clean.count() == len(ODD)
    none = toxicity.fit(docs, labels.limit(0))
    assert {r["score"] for r in toxicity.score(bent, none).collect()} == {0.0}


def brute_score(text, model):
    """The score from its definition: no automaton, no trie, no cache."""
    found = (text or "").lower().split()
    values = []
    for at, token in enumerate(found):
        word = token if token.isalpha() else re.sub(r"^\W+|[\W_]+$", "", token)
        stems = [word[:k] for k in range(len(word), 0, -1) if word[:k] in model.weights]
        near = sorted(e for e in model.fuzzy if distance_at_most_one(word, e[:-1]))
        entry, share = (word + "$", 1.0) if word + "$" in model.weights else (stems[0], 1.0) if stems else (near[0], toxicity.FUZZY_SHARE) if near else (None, 0.0)
        if entry and word:
            values.append(model.weights[entry] * share * toxicity.context(found, at))
    x = [max(values, default=0.0), toxicity.math.log1p(sum(values)), toxicity.math.log1p(100 * sum(values) / max(len(found), 1))]
    return 1 / (1 + toxicity.math.exp(-model.intercept - sum(a * b for a, b in zip(model.coefficients, x, strict=True))))


def test_toxicity_score_is_brute_force(spark):
    """Whole scores, for a model learnt on the given tables; and a fit repeats itself."""
    big = "/root/testdata/sf0.01"
    docs, labels = spark.read.parquet(f"{big}/documents.parquet"), spark.read.parquet(f"{big}/labels.parquet")
    model = toxicity.fit(docs, labels)
    again = toxicity.fit(docs.repartition(7), labels.repartition(3))
    assert (model.weights, model.fuzzy, model.coefficients, model.intercept) == (again.weights, again.fuzzy, again.coefficients, again.intercept)
    assert model.weights
    rnd = random.Random(12)
    entries = sorted(e.removesuffix("$") for e in model.weights)
    bent = []
    for i in range(150):
        words = [rnd.choice(["you", "said", '"', "the", "walk", rnd.choice(entries)]) for _ in range(12)]
        for k in range(0, 12, 3):  # one letter more, less or other
            w, c = words[k], rnd.randrange(len(words[k]))
            words[k] = rnd.choice([w[:c] + w[c + 1 :], w[:c] + "q" + w[c:], w[:c] + "q" + w[c + 1 :]]) or "x"
        bent.append((10**6 + i, " ".join(words)))
    rows = [tuple(r) for r in docs.select("doc_id", "text").limit(120).collect()] + bent + [(None, None), (10**7, " ")]
    got = {r["doc_id"]: r["score"] for r in toxicity.score(spark.createDataFrame(rows, "doc_id long, text string"), model).collect()}
    for i, text in rows:
        assert got[i] == pytest.approx(brute_score(text, model), abs=1e-9)


def test_held_out_fold(spark):
    got = {r["doc_id"]: r["h"] for r in spark.range(50).select(F.col("id").alias("doc_id"), toxicity.held_out("id").alias("h")).collect()}
    assert got == {i: toxicity.zlib.crc32(str(i).encode()) % 5 == 0 for i in range(50)}
