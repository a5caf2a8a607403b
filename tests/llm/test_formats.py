"""Chat formatting, packing, WARC, SentencePiece, pipeline: round trips and exact checks."""

import base64
import hashlib
import random
import zlib

import numpy as np
import pytest
import sentencepiece
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from silofd import _tokenizer_assets
from silofd.llm import chatformat, packing, sentencepieces, warc

NASTY = ["", "\\", "\\\\<", "</turn>\n", "<turn user>\n", "\\### Assistant: </turn> ok", "a\n\nb", "\n", " x ", "é😀", "<", ">", "\x02probe\x03"]


def test_template_is_reversible():
    t = chatformat.MarkedTurns()
    turns = [(r, x) for r in ("user", "a>b\n<\\", "") for x in NASTY]
    assert t.parse(t.render(turns)) == turns
    with pytest.raises(ValueError):
        t.parse("junk")


def test_spans_without_knowing_the_template():
    t = chatformat.MarkedTurns()
    turns = [("user", "\n\n"), ("assistant", NASTY[5]), ("user", ""), ("assistant", "\n</turn>\n")]
    found = chatformat.locate(t, turns)
    assert not found.rewrites_history and found.output == t.render(turns)
    assert [t.unescape(found.output[a:b]) for _, _, a, b in found.spans] == [x for _, x in turns]
    assert [s[0] for s in found.spans[1:]] == [s[1] for s in found.spans[:-1]] and found.spans[-1][1] == len(found.output)


class Forgetful:
    """Rewrites history: only the last answer is shown whole."""

    def render(self, turns):
        return "".join(f"[{r}] {x if k + 1 == len(turns) or r == 'user' else '...'}\n" for k, (r, x) in enumerate(turns))


def test_rewriting_is_detected():
    found = chatformat.locate(Forgetful(), [("user", "q"), ("assistant", "long answer"), ("user", "r")])
    assert found.rewrites_history and found.output == "[user] q\n[assistant] ...\n[user] r\n"
    assert [found.output[s[2] : s[3]] if s[2] >= 0 else None for s in found.spans] == ["q", None, "r"]


def test_a_text_left_out_is_told(spark):
    df = spark.createDataFrame([(1, 0, "user", "q"), (1, 1, "assistant", "gone"), (1, 2, "user", "r"), (2, 0, "assistant", "shown")], "conv_id long, turn long, role string, text string")

    class Hides:  # a template of the test's own, pickled by value
        def render(self, turns):
            return "".join(f"[{r}] {x if k + 1 == len(turns) or r == 'user' else '...'}\n" for k, (r, x) in enumerate(turns))

    formatted = chatformat.format_conversations(df, Hides())
    with pytest.raises(Exception, match="conversation 1 lacks texts of assistant"):
        chatformat.loss_mask(formatted).collect()
    got = {r["conv_id"]: r for r in chatformat.loss_mask(formatted, unlocated="skip").collect()}
    assert [(got[i]["n_unlocated"], len(got[i]["loss"])) for i in (1, 2)] == [(1, 0), (0, 1)]


def test_conversations(spark):
    rows = [(1, 1, "assistant", "b"), (1, 0, "user", "a"), (2, 0, None, None), (None, 0, "user", "n"), (3, 0, "user", "same"), (3, 0, "user", "same"), (4, None, "system", "s"), (4, 0, "assistant", "x" * 200000)]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").withColumn("formatted", F.lit("clash"))
    got = {r["conv_id"]: r for r in chatformat.loss_mask(chatformat.format_conversations(df)).collect()}
    t = chatformat.MarkedTurns()
    assert {k: t.parse(r["formatted"]) for k, r in got.items()} == {1: [("user", "a"), ("assistant", "b")], 2: [("", "")], None: [("user", "n")], 3: [("user", "same")] * 2, 4: [("system", "s"), ("assistant", "x" * 200000)]}
    assert [got[1]["formatted"][x["start"] : x["end"]] for x in got[1]["loss"]] == ["b"] and got[2]["loss"] == []
    assert chatformat.format_conversations(df.limit(0)).count() == 0


TEXTS = [None, "", "Hello, World's 12 3.5 it'd!!", "..'s ''re x_y", "ÀÉ naïve ½ ﬁ 😀 日本", "<|endoftext|> <|x|>", "İstanbul ΑΣ ǅ", "word " * 3000, "\x1f a\x85b\u00a0c\u2028d"]


def test_packing_ids_and_layout(spark):
    rows = [(i, t) for i, t in enumerate(TEXTS)] + [(7, TEXTS[7]), (None, "null id")]
    df = spark.createDataFrame(rows, "doc_id long, text string").withColumns({"piece": F.lit("clash"), "length": F.lit("clash")})
    got = packing.pack_documents(df, capacity=64, with_ids=True).collect()
    tok = Tokenizer.from_file(_tokenizer_assets.path(packing.TOKENIZER))
    expect = []
    for i, t in rows:
        ids = tok.encode(t or "", add_special_tokens=False).ids + [0]
        expect += [(i, k, 64 * k, ids[64 * k : 64 * k + 64]) for k in range(-(-len(ids) // 64))]
    assert sorted(map(str, expect)) == sorted(str((r["doc_id"], r["piece"], r["start"], list(r["ids"]))) for r in got)
    assert all(r["ids_crc32"] == zlib.crc32(np.array(r["ids"], "<u4").tobytes()) and r["length"] == len(r["ids"]) for r in got)
    bins = {}
    for r in got:
        bins.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for parts in bins.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at <= 64
    assert packing.pack_documents(df.limit(0)).count() == 0


def test_fast_encoder_is_the_tokenizer(spark, sf):
    tok, enc = Tokenizer.from_file(_tokenizer_assets.path(packing.TOKENIZER)), packing.WordEncoder()
    texts = [r[0] for r in spark.read.parquet(f"{sf}/documents.parquet").select("text").collect()]
    rnd = random.Random(4)
    texts += ["".join(rnd.choice("aZé'_.,1 \n9s-ſßÑ±×tdm") for _ in range(60)) for _ in range(400)]
    for t in texts:
        assert enc.encode(t) == np.array(tok.encode(t, add_special_tokens=False).ids, "<u4").tobytes()


def test_sum_of_squares_rule():
    rnd = random.Random(9)
    sizes = sorted((rnd.randint(1, 40) for _ in range(300)), reverse=True)
    bins, offsets = packing.sum_of_squares(sizes, 40)
    state = {}
    for size, b, o in zip(sizes, bins, offsets, strict=True):
        gaps = {}
        for level in state.values():
            if level < 40:
                gaps[40 - level] = gaps.get(40 - level, 0) + 1
        fits = [g for g in gaps if g >= size]
        if fits:
            def cost(g, gaps=gaps, size=size):
                new = dict(gaps)
                new[g] -= 1
                if g > size:
                    new[g - size] = new.get(g - size, 0) + 1
                return sum(n * n for n in new.values())

            assert cost(40 - o) == min(map(cost, fits))
        else:
            assert o == 0 and b not in state
        assert state.get(b, 0) == o
        state[b] = o + size
    assert len(state) <= -(-sum(sizes) // 40) + 2
    with pytest.raises(ValueError):
        packing.sum_of_squares([41], 40)


def test_sharded_packing_is_tight(spark):
    rnd = random.Random(1)
    df = spark.createDataFrame([(i, rnd.randint(1, 2048)) for i in range(3000)], "doc_id long, length long")
    got = packing.pack(df, shard_pieces=500)
    assert got.count() == 3000
    n, total = got.agg(F.count_distinct("sequence_id"), F.sum("length")).first()
    assert n <= 1.03 * total / 2048


def test_warc_round_trip(spark, tmp_path):
    long = "é<p>" * 30000
    rows = [(1, "http://a/é\n", "x"), (2, "u", "x"), (3, None, None), (4, "u", ""), (5, "u", long), (6, "u", long), (7, "u", "WARC/1.1\r\n\r\nfake\r\n\r\n"), (None, "n", "only"), (8, "u", "rep"), (8, "u", "rep")]
    df = spark.createDataFrame(rows, "page_id long, url string, html string").withColumns({"digest": F.lit(0), "value": F.lit(0)})

    def brute(min_bytes):
        best = {}
        for i, _, h in rows:
            best[h or ""] = max(best.get(h or "", -1), -1 if i is None else i)
        out = []
        for i, _, h in rows:
            b, k = (h or "").encode(), best[h or ""]
            stays = len(b) < min_bytes or k == (-1 if i is None else i)
            out.append((i, len(b), base64.b32encode(hashlib.sha1(b).digest()).decode(), "response" if stays else "revisit", None if stays else k))
        return sorted(map(str, out))

    for least in (0, 2):
        assert sorted(str(tuple(r)) for r in warc.archived(df, str(tmp_path / f"w{least}"), least).collect()) == brute(least)
    full = {r["page_id"]: r["payload"] for r in warc.read_archives(spark, str(tmp_path / "w0"), with_payload=True).collect()}
    assert full["6"].decode() == long and full["7"].decode() == rows[6][2]
    assert warc.archived(df.limit(0), str(tmp_path / "none")).count() == 0


def test_warc_damage():
    body = warc.chunked(b"abc" * 5000, 1000)
    assert warc.dechunked(body) == b"abc" * 5000
    for bad in (body[:-10], b"zz\r\n", b"5\r\nab", b""):
        with pytest.raises(warc.DamagedArchive):
            warc.dechunked(bad)
    assert warc.reassemble([2, 1, 2], [b"b", b"a", b"b"], 2) == b"ab"
    for args in (([1, 3], [b"a", b"c"], 2), ([1, 2], [b"a", b"b"], 3), ([1, 1], [b"a", b"b"], 1), ([1], [b"a"], None)):
        with pytest.raises(warc.DamagedArchive):
            warc.reassemble(*args)
    with pytest.raises(warc.DamagedArchive):
        list(warc.parse(warc.record([("WARC-Type", "response")], b"xyz")[:-3]))


def test_sentencepiece_is_the_library(spark, sf):
    sp = sentencepiece.SentencePieceProcessor(model_file=_tokenizer_assets.path(sentencepieces.MODEL))
    machine = sentencepieces.PieceTransducer()
    texts = [r[0] for r in spark.read.parquet(f"{sf}/documents.parquet").select("text").collect()]
    rnd = random.Random(8)
    texts += ["".join(rnd.choice("abcde ehtTion.,\n\té日😀 0019") for _ in range(50)) for _ in range(300)]
    texts += ["", " ", "  ", "a" * 60, "a▁b", "<0x41> <s> </s> <unk>", "\x00\x7f"]
    for t in texts:
        ids = machine.encode(t)
        assert ids == sp.encode(t)
        assert machine.decode(ids) == t.replace("▁", " ")


def test_sentencepiece_path_weights():
    """The least path by the semiring is the least of all paths, weighed one by one."""
    m = sentencepieces.PieceTransducer()

    def paths(text, at=0, last=sentencepieces.START):
        if at == len(text):
            yield 0.0, []
            return
        for end, weight, piece in m.lexicon.arcs(text, at):
            step = m.neighbours.weight(last, piece)
            ids = [piece] if piece >= 0 else m.lexicon.spelled(text[at])
            for rest, tail in paths(text, end, piece):
                yield weight + step + rest, [*ids, *tail]

    rnd = random.Random(6)
    texts = ["▁the", "▁other", "aa", "aaaaa", "é😀x", "日", "\ud800", "▁▁▁", *("▁" + "".join(rnd.choice("ehtionr") for _ in range(6)) for _ in range(25))]
    for text in texts:
        every = sorted(paths(text), key=lambda p: p[0])
        finite = [p for p in every if p[0] < sentencepieces.ZERO]
        weight, ids = sentencepieces.shortest_path(text, m.lexicon, m.neighbours)
        assert (weight, ids) == finite[0] and len(finite) == 1  # one segmentation has stable neighbours only
        assert sentencepieces.only_path(text, m.lexicon, m.neighbours) == ids
        scores = sum(-m.neighbours.score[m.neighbours.spelling[i]] for i in ids if i not in m.byte_of)
        assert weight == scores + sentencepieces.BYTE_WEIGHT * sum(i in m.byte_of for i in ids)
    assert len(list(paths("aaaaa"))) > 3  # there was something to choose from
    for _ in range(400):  # longer texts: both searches of the composition
        text = "".join(rnd.choice("▁aeinorst.,é日0x") for _ in range(rnd.randint(1, 40)))
        assert sentencepieces.only_path(text, m.lexicon, m.neighbours) == sentencepieces.shortest_path(text, m.lexicon, m.neighbours)[1]


def test_sentencepiece_keeps_the_better_of_two_states():
    """A toy lexicon without neighbours to forbid: the least sum wins, and a byte arc does not displace a piece that ends there too."""
    lex = sentencepieces.Lexicon(byte_ids={b: b for b in range(256)})
    for piece, (spelling, weight) in enumerate((("a", 5.0), ("ab", 9.0), ("bc", 1.0), ("b", 3.0), ("c", 3.0), ("ax", 2.0)), 300):
        lex.add(spelling, piece, weight)
    free = sentencepieces.Neighbours([""] * 400, {}, {a * 400 + b: 0.0 for a in range(300, 306) for b in range(300, 306)})
    assert sentencepieces.shortest_path("abc", lex, free) == (6.0, [300, 302])
    assert sentencepieces.shortest_path("ax", lex, free) == (2.0, [305])
    barred = sentencepieces.Neighbours([""] * 400, {}, free.known | {300 * 400 + 302: sentencepieces.ZERO})
    assert sentencepieces.shortest_path("abc", lex, barred) == (11.0, [300, 303, 304])


def test_normaliser_is_read_from_the_model():
    m = sentencepieces.PieceTransducer()
    assert m.spec == sentencepieces.NormaliserSpec(b"", True, False, True)
    sp = sentencepiece.SentencePieceProcessor(model_file=_tokenizer_assets.path(sentencepieces.MODEL))
    for t in (" a  b ", "", "x", "  "):
        assert (m.normaliser.run(t, 0) if t else "") == sp.normalize(t)
    tight = sentencepieces.Normaliser.compile(sentencepieces.NormaliserSpec())
    assert tight.run("  a  b c ", 0) == "▁a▁b▁c"
    with pytest.raises(ValueError):
        sentencepieces.Normaliser.compile(sentencepieces.NormaliserSpec(b"x"))


def test_sentencepiece_columns(spark):
    df = spark.createDataFrame([(1, "Hello  world\n"), (2, None), (2, None), (None, "x")], "doc_id long, text string").withColumn("pieces", F.lit("clash"))
    coded = sentencepieces.encode(df)
    back = [(r["doc_id"], r["text"]) for r in sentencepieces.decode(coded).collect()]
    assert sorted(map(str, back)) == sorted(map(str, [(1, "Hello  world\n"), (2, ""), (2, ""), (None, "x")]))
    assert sentencepieces.round_trip(df).where("restored").count() == 4 and sentencepieces.round_trip(df.limit(0)).count() == 0


def test_pipeline_stages(spark, sf):
    import corpus_pipeline
    from silofd.llm import exactdedup, quality, toxicity
    from test_nearcopies import brute_stays

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    got = corpus_pipeline.run(spark, sf).collect()
    # brute force on the driver, from the operators' scalar parts
    model = toxicity.fit(docs, spark.read.parquet(f"{sf}/labels.parquet"))
    scores = toxicity.scorer(model)()
    rows = [(r["doc_id"], r["text"]) for r in docs.collect()]
    rows = [r for r, s in zip(rows, scores([t for _, t in rows]), strict=True) if s < 0.5]
    good = {r["doc_id"] for r in quality.apply_policy(quality.ledger(docs)).where("kept").collect()}
    rows = [r for r in rows if r[0] in good]
    best = {}
    for i, t in rows:
        key = exactdedup.normalised(t)
        best[key] = min(best.get(key, (0, i)), (-len(t), i))
    stay = {i for _, i in best.values()}
    rows = sorted(r for r in rows if r[0] in stay)
    kept = brute_stays(rows)
    assert {r["doc_id"] for r in got} == kept
    tok = Tokenizer.from_file(_tokenizer_assets.path(packing.TOKENIZER))
    texts = dict(rows)
    assert sum(r["length"] for r in got) == sum(len(tok.encode(texts[i], add_special_tokens=False).ids) + 1 for i in kept)
