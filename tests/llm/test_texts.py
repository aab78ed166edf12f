"""Token counts, packing, sentence pieces, quality rules and language against the libraries and plain versions."""

import random
import re
import zlib

import numpy as np
import pytest
import regex

from pointcount.llm import langid, packing, pieces, quality_model, rules, tokens

ALPHABET = ["a", "aa", "B", "é", " ", "  ", "▁", "\n", "\t", "1", "!", "漢", "🙂", "the", "ing", " er", " th", "\x00", "\x1c", "\x85", " ", "́", " t", "1234", "<|endoftext|>", "'s"]
WORD = re.compile(r"[^\x20\x09-\x0D]+")


def fuzz(n, seed=1):
    rng = random.Random(seed)
    return ["".join(rng.choice(ALPHABET) for _ in range(rng.randint(0, 16))) for _ in range(n)]


LONG = " ".join(f"word{i % 977}" for i in range(60_000))  # longer than a block
ROWS = [(1, "the quick brown fox"), (2, None), (3, ""), (4, " lead  and\n trail "), (4, " lead  and\n trail "), (None, "no id"), (5, LONG), (6, "x" * 300_000), (7, "Ünï—çødé 漢字 🙂 <|endoftext|> end")]


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls, empty and very long texts, repeated rows and clashing columns."""
    return spark.createDataFrame([(i, t, "x", 1, 2) for i, t in ROWS], "doc_id long, text string, score string, shard int, n_tokens int")


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], "doc_id long, text string, lang string, source string")


def library():
    from tokenizers import Tokenizer

    return Tokenizer.from_file(tokens.vocabulary_path())


def test_counts_and_ids_equal_the_library():
    own, lib = fuzz(3000), library()
    want = [e.ids for e in lib.encode_batch(own, add_special_tokens=False)]
    raw = [t.encode() for t in own]
    assert tokens.counter_for(tokens.vocabulary_path()).of(raw) == [len(w) for w in want]
    assert [x.tolist() for x in packing.ids_for(tokens.vocabulary_path()).of(raw)] == want


def test_tables_start_anew_when_full():
    class Small(packing.UnitIds):
        capacity = 64

    own = [f"w{i} x{i} y{i % 7}" for i in range(400)]
    small = Small(tokens.vocabulary_path())
    got = [x.tolist() for part in (own[:20], own[20:40], own[:20]) for x in small.of([t.encode() for t in part])]
    lib = library()
    assert got == [lib.encode(t, add_special_tokens=False).ids for t in own[:20] + own[20:40] + own[:20]]


def test_token_counts(odd, none):
    lib, got = library(), tokens.token_counts(odd).collect()
    assert sorted((r["doc_id"] or 0, r["n_bytes"], r["n_tokens"], r["over_limit"]) for r in got) == sorted((i or 0, len((t or "").encode()), n := len(lib.encode(t or "", add_special_tokens=False).ids), n > 512) for i, t in ROWS)
    assert tokens.token_counts(none).collect() == []


def test_every_character_is_classed_as_the_library_does():
    """Each character that two versions of the Unicode tables class differently, and a share of all others, in contexts."""
    lib, counter = library(), tokens.counter_for(tokens.vocabulary_path())
    chars = tokens.disputed() + [chr(c) for c in range(0x80, 0x30000, 37) if not 0xD800 <= c < 0xE000]
    texts = [f"{a}{c}{b} {c}" for c in chars for a, b in (("a", "b"), ("1", "2"), ("!", "\u9239"))]
    assert counter.of([t.encode() for t in texts]) == [len(e.ids) for e in lib.encode_batch(texts, add_special_tokens=False)]
    assert tokens.ranges(["a", "b", "c", "x"]) == "\\U00000061-\\U00000063\\U00000078-\\U00000078"


def test_a_stale_twin_is_not_used(tmp_path):
    import shutil

    path = tokens.vocabulary_path()
    shutil.copy(path, tmp_path / "own.json")
    lines = open(path.removesuffix(".json") + ".tiktoken", "rb").read().splitlines()
    (tmp_path / "own.tiktoken").write_bytes(b"\n".join(lines))
    assert packing.ranked_twin(str(tmp_path / "own.json")) is not None
    (tmp_path / "own.tiktoken").write_bytes(b"\n".join(lines[:-1]))
    assert packing.ranked_twin(str(tmp_path / "own.json")) is None


def test_differencing_balances():
    sums, windows = packing.difference([8, 7, 6, 5, 4], 2)
    assert sorted(sums.tolist()) == [14, 16] and sorted(i for w in windows for i in w) == [0, 1, 2, 3, 4]
    rng = random.Random(3)
    for _ in range(20):
        sizes = [rng.randint(1, 100) for _ in range(rng.randint(1, 60))]
        whole = packing.windows_of(sizes, 128, cut=False)
        assert sorted(p for w in whole for p in w) == [(i, 0, n) for i, n in enumerate(sizes)] and all(sum(b - a for _, a, b in w) <= 128 for w in whole)
        assert len(whole) <= -(-sum(sizes) // 128) * 2
        out = packing.windows_of(sizes, 128)
        pieces = sorted(p for w in out for p in w)
        assert all(sum(b - a for _, a, b in w) <= 128 for w in out) and len(out) <= len(whole)
        for i, n in enumerate(sizes):
            own = [(a, b) for k, a, b in pieces if k == i]
            assert own[0][0] == 0 and own[-1][1] == n and all(x[1] == y[0] for x, y in zip(own, own[1:]))
            assert all(b - a >= min(n, 4) for a, b in own)
    assert sorted(packing.windows_of([7, 7, 7], 10, cut=False)) == [[(0, 0, 7)], [(1, 0, 7)], [(2, 0, 7)]]  # the count rises


def test_tails_stay_whole(spark):
    """Nearly all documents that fit in a sequence lie in one piece, and sequences are nearly full."""
    rng = random.Random(9)
    docs = spark.createDataFrame([(i, " ".join(rng.choice(["tree", "house", "of", "the", "unknowable"]) for _ in range(rng.randint(5, 900)))) for i in range(3000)], "doc_id long, text string").coalesce(1)
    rows = packing.pack(docs).collect()
    sequences = {}
    for r in rows:
        sequences[r["sequence_id"]] = sequences.get(r["sequence_id"], 0) + r["length"]
    assert len(rows) / 3000 < 1.6 and sum(sequences.values()) / len(sequences) / 1024 > 0.985


def test_packing_round_trip(odd, none):
    lib, rows = library(), packing.pack(odd, group=4).collect()
    ids = {i: lib.encode(t or "", add_special_tokens=False).ids + [0] for i, t in ROWS}
    by_doc, by_seq = {}, {}
    for r in rows:
        by_doc.setdefault(r["doc_id"], []).append((r["start"], r["length"], r["ids_crc32"], r["doc_tokens"]))
        by_seq.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for i, parts in by_doc.items():
        copies = sum(x == i for x, _ in ROWS)
        at = 0
        for start, n, crc, total in sorted(parts)[::copies]:
            assert start == at and total == len(ids[i]) and crc == zlib.crc32(np.array(ids[i][start : start + n], "<u4").tobytes())
            at += n
        assert at == len(ids[i])
    for parts in by_seq.values():
        at = 0
        for offset, n in sorted(parts):
            assert offset == at
            at += n
        assert at <= 1024
    assert packing.pack(none).collect() == []


def test_sequences_hold_the_ids(odd):
    import corpus_pipeline

    lib, by_doc, by_seq = library(), {}, {}
    for r in corpus_pipeline.pack(None, odd.where("doc_id <> 4"), "").collect():
        ids = np.frombuffer(r["ids"], "<u4").tolist()
        assert len(ids) == r["length"]
        by_doc.setdefault(r["doc_id"], []).append((r["start"], ids))
        by_seq.setdefault(r["sequence_id"], []).append((r["offset"], ids))
    for i, parts in by_doc.items():
        assert [x for _, ids in sorted(parts) for x in ids] == lib.encode(dict(ROWS)[i] or "", add_special_tokens=False).ids + [0]
    assert all(sum(len(ids) for _, ids in parts) <= 1024 for parts in by_seq.values())


def test_sentence_pieces_equal_the_library(odd, none):
    import sentencepiece

    path = tokens.vocabulary_path(pieces.MODEL)
    lib, own = sentencepiece.SentencePieceProcessor(model_file=path), fuzz(3000, 2)
    words = pieces.words_for(path)
    for text, got in zip(own, words.of([t.encode() for t in own])):
        assert got.tolist() == lib.encode(text)
        assert pieces.decode(words.lattice, got.tolist()) == lib.decode(got.tolist())
    rows = pieces.encode_documents(odd, with_ids=True).collect()
    for r in rows:
        text = dict((i, t) for i, t in ROWS)[r["doc_id"]] or ""
        assert r["ids"] == lib.encode(text) and r["round_trip"]
    assert pieces.encode_documents(none).collect() == []


def test_documents_are_decoded(spark, odd):
    mark = spark.createDataFrame([(8, "a▁b  c")], "doc_id long, text string")
    rows = pieces.encode_documents(odd.select("doc_id", "text").unionByName(mark), with_ids=True)
    got = {r["doc_id"]: r["text"] for r in pieces.decode_documents(rows).collect()}
    assert got == {i: t or "" for i, t in ROWS} | {8: "a b  c"}
    assert {r["doc_id"] for r in rows.where("not round_trip").collect()} == {8}
    words = pieces.words_for(tokens.vocabulary_path(pieces.MODEL))
    ids = words.of([b"two words"])[0].tolist()
    assert pieces.comes_back(words.lattice, ids, b"two words")
    assert not pieces.comes_back(words.lattice, ids[::-1], b"two words") and not pieces.comes_back(words.lattice, ids, b"twowords")


def test_viterbi_takes_the_best_sum():
    """With a unigram model's free transitions the forward pass finds the largest sum of scores."""
    lattice = pieces.Lattice(tokens.vocabulary_path(pieces.MODEL), kind="unigram")

    def best(word):
        top = {0: (0.0, [])}
        for end in range(1, len(word) + 1):
            options = [(top[s][0] + lattice.scores.get(word[s:end], -1e6 if end - s == 1 else -1e18), top[s][1] + [word[s:end]]) for s in range(max(0, end - 16), end)]
            top[end] = max(options, key=lambda x: x[0])
        return top[len(word)][0]

    words = sorted({"▁" + w for w in "there these the thing things thin 漢字 a aa aaa international".split()})
    for word, parts in lattice.forward(words).items():
        assert "".join(parts) == word
        assert sum(lattice.scores.get(p, -1e6) for p in parts) == pytest.approx(best(word))


def plain_rules(text):
    words = WORD.findall(text)
    places = {}
    for i in range(len(words) - 4):
        places.setdefault(tuple(words[i : i + 5]), []).append(i)
    inside = {k for at in places.values() if len(at) > 1 for i in at for k in range(i, i + 5)}
    seen, dup = set(), 0
    for line in text.split("\n"):
        if WORD.search(line):
            dup += line in seen
            seen.add(line)
    return len(words), sum(map(len, words)), len(re.findall(r"[#*$%&|<>]", text)), dup, len(inside)


def plain_coverage(text):
    """Largest share of word characters in repeated n-grams, share of word bytes in repeated lines, and the verdict."""
    words = WORD.findall(text)
    chars, shares = sum(map(len, words)), {}
    for n in rules.COVERAGE_LIMITS:
        places = {}
        for i in range(len(words) - n + 1):
            places.setdefault(tuple(words[i : i + n]), []).append(i)
        inside = {k for at in places.values() if len(at) > 1 for i in at for k in range(i, i + n)}
        shares[n] = sum(len(words[k]) for k in inside) / max(1, chars)
    seen, dup = set(), 0
    for line in text.split("\n"):
        if line in seen:
            dup += sum(len(w.encode()) for w in WORD.findall(line))
        seen.add(line)
    lines = dup / max(1, sum(len(w.encode()) for w in words))
    return max(shares.values()), lines, lines <= rules.LINE_COVERAGE_LIMIT and all(shares[n] <= x for n, x in rules.COVERAGE_LIMITS.items())


def test_quality_rules(odd, none):
    texts = fuzz(500, 4) + ["a b c d e f g h i j\n" * 5, "é è ê " * 9, "one two three four five six seven eight nine ten"]
    for t in texts:
        got = rules.measure(t.encode(), rules.COVERAGE_LIMITS, rules.LINE_COVERAGE_LIMIT)
        assert got[:5] == plain_rules(t), t
        assert got[5] == (got[0] < 10 or 100 * got[4] > 20 * got[0])
        best, lines, kept = plain_coverage(t)
        assert got[7] == pytest.approx(best) and got[8] == pytest.approx(lines) and got[6] == (kept and not got[5]), t
    assert rules.measure(texts[-1].encode(), rules.COVERAGE_LIMITS, 0.3)[6]
    assert len(rules.quality_rules(odd).collect()) == len(ROWS) and rules.quality_rules(none).collect() == []
    assert rules.kept_documents(odd).columns == odd.columns


def test_quality_classifier(spark, odd, none):
    rng = random.Random(5)
    good = [(i, " ".join(rng.choice(["alpha", "beta", "gamma", "delta", "of", "the"]) for _ in range(rng.randint(5, 80))) + ".") for i in range(300)]
    bad = [(i + 300, " ".join(rng.choice(["ALPHA!!", "BETA!!"]) for _ in range(rng.randint(5, 80)))) for i in range(60)]
    docs = spark.createDataFrame(good + bad + [(None, "a"), (999, None)], "doc_id long, text string")
    labels = spark.createDataFrame([(i, int(i < 300), 0) for i in range(360)], "doc_id long, quality int, toxic int")
    rows = quality_model.quality_scores(docs, labels).collect()
    assert len(rows) == 362 and all(0 <= r["score"] <= 1 for r in rows)
    for r in rows:
        if r["doc_id"] is not None:
            assert r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 4 == 2)
            if r["doc_id"] < 360:
                assert r["predicted"] == int(r["doc_id"] < 300)
    assert {r["score"] for r in quality_model.quality_scores(odd, labels.limit(0)).collect()} == {0.5}
    assert quality_model.quality_scores(none, labels).collect() == []


def test_discriminant_is_the_textbook_one(spark):
    """Scores of the given tables against a plain quadratic discriminant, and held-out quality."""
    sf = "/root/testdata/sf0.01"
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    x = {r["doc_id"]: np.array(quality_model.statistics((r["text"] or "").encode())) for r in docs.collect()}
    y = {r["doc_id"]: r["quality"] for r in labels.collect()}
    learnt = {k: np.stack([x[i] for i in x if y.get(i) == k and zlib.crc32(str(i).encode()) % 4 != 2]) for k in (0, 1)}
    covs = {k: np.cov(z.T, bias=True) for k, z in learnt.items()}
    pooled = sum(covs[k] * len(learnt[k]) for k in (0, 1)) / sum(map(len, learnt.values()))

    def density(k, v):
        cov = 0.9 * covs[k] + 0.1 * pooled + np.diag(1e-3 + 0.02 * np.diag(pooled))
        gap = v - learnt[k].mean(0)
        return -0.5 * (gap @ np.linalg.solve(cov, gap) + np.linalg.slogdet(cov)[1])

    rows = quality_model.quality_scores(docs, labels).collect()
    assert len(rows) == len(x)
    for r in rows:
        v = x[r["doc_id"]]
        assert r["score"] == pytest.approx(1 / (1 + np.exp(-np.clip(0.5 * (density(1, v) - density(0, v)), -500, 500))), abs=1e-6)
    judged = [(r["score"], y[r["doc_id"]]) for r in rows if r["held_out"] and r["doc_id"] in y]
    good, bad = [s for s, k in judged if k == 1], [s for s, k in judged if k == 0]
    assert np.mean([a > b for a in good for b in bad]) > 0.9


def plain_language(model, text):
    """Scores by the definition: known words by log share, others by the mean over their longest known n-grams."""
    total, n = np.zeros(len(model.languages)), 0
    for word in regex.findall(r"\p{L}+", text.lower()):
        n += 1
        if word in model.words:
            total += model.word_rows[model.words[word]]
            continue
        for size in range(langid.LONGEST, 0, -1):
            marked = f"<{word}>" if size > 1 else word
            known = [marked[i : i + size] for i in range(len(marked) - size + 1) if marked[i : i + size] in model.pieces]
            if known:
                total += sum(model.piece_rows[model.pieces[g]] for g in known) / len(known)
                break
    return total, n


def test_language_against_the_definition(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    model = langid.learn(docs, most_docs=1 << 40)
    rows = {r["doc_id"]: r for r in langid.predict(docs, model).collect()}
    own, right = docs.collect(), []
    counts = {}
    for r in own:
        if zlib.crc32(str(r["doc_id"]).encode()) % 3 != 1 and r["lang"]:
            c = counts.setdefault(r["lang"], {})
            for w in regex.findall(r"\p{L}+", (r["text"] or "").lower()):
                c[w] = c.get(w, 0) + 1
    for word, at in list(model.words.items())[::500]:  # shares of the words kept, mixed with their mean
        share = np.array([counts[x].get(word, 0) / sum(counts[x].get(w, 0) for w in model.words) for x in model.languages])
        assert model.word_rows[at] == pytest.approx(np.log(0.99 * share + 0.01 * share.mean()))
    for r in own:
        total, n = plain_language(model, r["text"] or "")
        got = rows[r["doc_id"]]
        assert (got["lang_pred"] == "und") == (n == 0)
        if n:
            assert total[model.languages.index(got["lang_pred"])] == pytest.approx(total.max())
            if r["lang"] and got["held_out"]:
                right.append(got["lang_pred"] == r["lang"])
    assert np.mean(right) > 0.97


def test_no_language_is_left_out(spark):
    """A language of two documents beside one of hundreds, and more languages than the tables could hold at full size."""
    rng = random.Random(8)
    rows = [(i, " ".join(rng.choice(["water", "tree", "of", "house", "river"]) for _ in range(20)), "en") for i in range(600)]
    rows += [(1000 + i, "vesi puu talo joki", "fi") for i in range(6)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    got = {r["doc_id"]: r["lang_pred"] for r in langid.languages(docs, most_docs=100).collect()}
    assert all(got[i] == ("en" if i < 1000 else "fi") for i in got)
    many = spark.createDataFrame([(i, f"w{chr(97 + i % 26)}{chr(97 + i // 26 % 26)}x " * 3, f"l{i % 300}") for i in range(3000)], "doc_id long, text string, lang string")
    assert len(langid.learn(many).languages) == 300


def test_language(spark, odd, none):
    rng = random.Random(6)
    words = {"en": "the of and house water tree".split(), "de": "der und haus wasser baum nicht".split()}
    rows = [(i, " ".join(rng.choice(words[x]) for _ in range(12)), x) for i in range(120) for x in [("en", "de")[i % 2]]]
    docs = spark.createDataFrame(rows + [(500, None, "en"), (501, "12 !? \u00bd \u00b2 \u2460", "de"), (502, "hausbaum wasserbaum", None), (None, "the house", "en")], "doc_id long, text string, lang string")
    got = {r["doc_id"]: r for r in langid.languages(docs).collect()}
    assert all(got[i]["lang_pred"] == x for i, _, x in rows) and got[502]["lang_pred"] == "de" and got[None]["lang_pred"] == "en"
    assert got[500]["lang_pred"] == got[501]["lang_pred"] == "und" and got[500]["score"] == 0
    assert all(got[i]["held_out"] == (zlib.crc32(str(i).encode()) % 3 == 1) for i in range(120))
    assert {r["lang_pred"] for r in langid.languages(odd.withColumn("lang", odd["score"].substr(5, 1)).where("false")).collect()} == set()
    assert langid.languages(none).collect() == []
