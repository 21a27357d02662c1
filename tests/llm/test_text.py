"""Text operators against brute force and public tokenizers."""

import hashlib
import random
import re
import subprocess
import sys
from pathlib import Path

import numpy as np
from streamtruss import _tokenizer_assets
import pyarrow as pa
import tiktoken
from pyspark.sql import functions as F

from streamtruss.llm import bpe, langid, licenses, line_dedup, mixing, quality_crf, signature_tree, url_filter
from streamtruss.llm.common import HashIndex, shingle_sets, words_of

RANKS = _tokenizer_assets.path("byte_bpe_50k.tiktoken")
DOCS = "doc_id long, text string, lang string, source string, n_chars long"


def docs(spark, texts, source="a"):
    return spark.createDataFrame([(i, t, "en", source, 0) for i, t in enumerate(texts)], DOCS)


def tokenizer():
    return tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=bpe.tokenizer(RANKS).ranks, special_tokens={})


def test_bpe_equals_the_library_on_random_text():
    r, want = random.Random(5), tokenizer()
    alphabet = list("ab sdtmrevl'' \t\n  1é!% 　世🙂") + ["'ll", "'ve", " 'I", "'M", "\r\n", "  \n "]
    texts = ["".join(r.choice(alphabet) for _ in range(r.randint(0, 60))) for _ in range(1500)] + ["x" * 5000, "ab" * 60 + " 's" * 90, "", "!" * 400 + "'s"]
    for text, (ids, starts) in zip(texts, bpe._encoded(RANKS, texts), strict=True):
        assert np.frombuffer(ids, "<u4").tolist() == want.encode_ordinary(text), text
        assert bpe.tokenizer(RANKS).decode(ids) == text.encode()
        raw = text.encode()
        stops = [*starts[1:], len(raw)][: len(starts)]
        assert [raw[a:b].decode() for a, b in zip(starts, stops, strict=True)] == tokenizer_pieces(text)


def tokenizer_pieces(text):
    import regex

    return regex.findall(_tokenizer_assets.PATTERN, text)


def test_very_long_text_goes_in_parts():
    text = "some words, it's \n\n fine  " * 200
    parts = bpe.safe_parts(text, limit=100)
    assert len(parts) > 10 and "".join(parts) == text
    want = tokenizer().encode_ordinary(text)
    assert [i for p in parts for i in tokenizer().encode_ordinary(p)] == want


def test_loading_a_tokenizer_takes_little_memory():
    """All workers of an executor load it at once: what they free again must be small too."""
    code = """if True:
        import sys, tiktoken
        from streamtruss.llm import bpe
        def peak():
            return int(next(line for line in open("/proc/self/status") if line.startswith("VmHWM")).split()[1])
        before = peak()
        bpe.tokenizer(sys.argv[1])
        bpe._classes()
        print((peak() - before) // 1024)"""
    done = subprocess.run([sys.executable, "-c", code, RANKS], capture_output=True, text=True, check=True, cwd=Path(__file__).parents[2])
    assert int(done.stdout) < 50


def test_bpe_queries(spark):
    df = docs(spark, ["it's  a test", None, "", "a\n\nb"]).withColumn("ids", F.lit(1))
    got = {r.doc_id: r for r in bpe.round_trip(df, RANKS).collect()}
    empty = hashlib.sha256(b"").hexdigest()
    assert got[1].n_tokens == got[2].n_tokens == 0 and got[1].ids_sha256 == got[2].decoded_sha256 == empty
    assert got[0].decoded_sha256 == hashlib.sha256(b"it's  a test").hexdigest()
    back = {r.doc_id: bytes(r.bytes) for r in bpe.decode(bpe.encode(df, RANKS), RANKS).collect()}
    assert back == {0: b"it's  a test", 1: b"", 2: b"", 3: b"a\n\nb"}
    assert bpe.round_trip(df.limit(0), RANKS).count() == 0


def test_word_hashes_and_index():
    texts = ["A b  a", None, "", "x", "a B\ta\n", "\x85a"]
    words, first = words_of(texts)
    got = [words[a:b].tolist() for a, b in zip(first, first[1:], strict=False)]
    assert got[0] == got[4] and got[0][0] == got[0][2] != got[0][1] and got[1] == got[2] == [] and len(got[3]) == 1 and got[5] != got[0][:1]
    assert len(shingle_sets(words[:3], 3)) == 1 and len(shingle_sets(words[:3], 5)) == 1 and not len(shingle_sets(words[:0], 3))
    keys = np.random.default_rng(1).integers(0, 2**64, 1000, dtype=np.uint64)
    index = HashIndex(keys)
    assert (index.find(keys) == np.arange(1000)).all() and (index.find(keys + np.uint64(1)) == -1).all()


def near_texts(seed=3, groups=12):
    r = random.Random(seed)
    out = []
    for _ in range(groups):
        words = [f"w{r.randrange(400)}" for _ in range(r.choice([2, 8, 40, 90]))]
        for _ in range(r.choice([1, 2, 4])):
            copy = list(words)
            for _ in range(r.choice([0, 0, 1, 2])):
                copy[r.randrange(len(copy))] = f"z{r.randrange(99)}"
            out.append(" ".join(copy).upper() if r.random() < 0.3 else " ".join(copy))
    return [*out, None, "", "  \n", "one", "one"]


def brute_components(texts, width, num, den):
    sets = []
    for t in texts:
        w = re.findall(rb"[^\x20\x09-\x0D]+", (t or "").encode().lower())
        sets.append({tuple(w[i : i + width]) for i in range(len(w) - width + 1)} if len(w) >= width else ({tuple(w)} if w else set()))
    label = list(range(len(texts)))
    for _ in texts:
        for i, a in enumerate(sets):
            for j, b in enumerate(sets):
                if a and b and den * len(a & b) >= num * len(a | b):
                    label[i] = label[j] = min(label[i], label[j])
    return {i: (len(s), label[i]) for i, s in enumerate(sets)}


def test_jaccard_join(spark):
    texts = near_texts()
    for width, num, den in ((3, 90, 100), (5, 8, 10)):
        got = {r.doc_id: (r.n_shingles, r.component_id) for r in signature_tree.near_duplicates(docs(spark, texts), width, num, den).collect()}
        assert got == brute_components(texts, width, num, den)
    kept = {r.doc_id for r in signature_tree.keep_one(docs(spark, texts)).collect()}
    assert kept == {i for i, (_, c) in brute_components(texts, 5, 8, 10).items() if i == c}


def test_jaccard_join_splits_large_classes(spark, monkeypatch):
    monkeypatch.setattr(signature_tree, "PART_ROWS", 4)
    base = [f"v{i}" for i in range(60)]
    texts = [" ".join([*base[:i], f"q{i}", *base[i:]]) for i in range(0, 24)] + [" ".join(base[:50])]
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in signature_tree.near_duplicates(docs(spark, texts), 3, 80, 100).collect()}
    assert got == brute_components(texts, 3, 80, 100)


def test_repeated_lines(spark):
    line = "the quick brown fox jumps over the lazy dog near the old river bank today"
    like = line.replace("lazy", "idle")
    texts = [f"{line}\nunique line number one goes here\nshort", f"other things entirely in this first line\n{line}\n\n ", f"{like}\nshort\nshort\n\n ", None, "", line + "\n" + line]
    got = {r.doc_id: r for r in line_dedup.drop_repeated(docs(spark, texts), 6, 10).collect()}
    assert got[0].text == texts[0] and got[1].text == "other things entirely in this first line\n\n "
    assert got[2].text == "\n " and got[3].text is None and got[4].text == "" and got[5].text == ""
    assert [(got[i]._lines, got[i]._dropped) for i in range(6)] == [(3, 0), (4, 1), (5, 3), (0, 0), (1, 0), (2, 2)]
    assert line_dedup.repeated_lines(docs(spark, texts).limit(0)).count() == 0


def brute_lines(texts, num, den):
    """Numbers of the lines that go, by all pairs of lines."""
    rows = [(i, k, x) for i, t in enumerate(texts) for k, x in enumerate((t or "").split("\n")) if x.strip(" \t\r\x0b\x0c")]
    sets = [{x[j : j + 10] for j in range(len(x) - 9)} if len(x) > 10 else {x} for _, _, x in rows]
    label = list(range(len(rows)))

    def find(a):
        while label[a] != a:
            a = label[a]
        return a

    pairs = 0
    for a in range(len(rows)):
        for b in range(a):
            if den * len(sets[a] & sets[b]) >= num * len(sets[a] | sets[b]):
                pairs += rows[a][2] != rows[b][2]
                x, y = find(a), find(b)
                label[max(x, y)] = min(x, y)
    out = {}
    for a, (i, k, _) in enumerate(rows):
        if find(a) != a:
            out.setdefault(i, set()).add(k)
    return out, pairs


def test_texts_are_cut_into_lines_once(spark):
    docs = spark.createDataFrame([(-3, "a\nb\na\n\n\nb"), (-4, "b"), (2, None), (5, "é\nb")], "doc_id long, text string")
    done = line_dedup.drop_repeated(docs)
    # a lambda with a split in it would cut the whole text again for every line that stays
    assert "lambdafunction(split(" not in done._jdf.queryExecution().analyzed().toString()
    assert {r.doc_id: (r.text, r["_lines"], r["_dropped"]) for r in done.collect()} == {-4: ("b", 1, 0), -3: ("a\n\n", 6, 3), 2: (None, 0, 0), 5: ("é", 2, 1)}


def test_shingles_of_lines_together_are_those_of_each(spark):
    lines = ["a", "é" * 10, "é" * 11, "漢字 and more of it", "x", "long €" * 30_000]
    together = line_dedup._token_sets(pa.array(lines))
    for line, found in zip(lines, together, strict=True):
        assert found.tolist() == np.unique(line_dedup.shingle_hashes(np.frombuffer(line.encode(), dtype=np.uint8))).tolist()


def test_repeated_lines_against_all_pairs(spark):
    r = random.Random(8)
    base = [" ".join(r.choice(["alpha", "beta", "gamma", "delta", "omega", "zé", "世界"]) + str(r.randrange(50)) for _ in range(r.choice([1, 2, 4, 13, 30]))) for _ in range(70)]

    def near(line):
        return [line, line + " x", line[1:], line.replace("a", "o", 1), line + " one word more"][r.randrange(5)]

    texts = ["\n".join(near(r.choice(base)) for _ in range(r.randrange(1, 8))) for _ in range(90)] + [None, "", " \n\t", "a\na", "}", "}"]
    got = {x.doc_id: set(x.drop) for x in line_dedup.repeated_lines(docs(spark, texts)).collect()}
    want, pairs = brute_lines(texts, 8, 10)
    assert pairs > 100
    wanted, found = ({(i, k) for i, ks in x.items() for k in ks} for x in (want, got))
    assert not found - wanted and len(wanted - found) <= 0.01 * len(wanted)


def test_bands_meet_pairs_at_the_threshold():
    """Share of pairs of similarity 0.8 that share a band, by lines of few and of many shingles: 0.999 by independent orders."""
    r = np.random.default_rng(4)
    for size in (9, 45, 450):
        low = [np.full((2000, 30), 2**32 - 1, dtype=np.uint32) for _ in range(2)]
        for i in range(2000):
            tokens = r.integers(0, 2**32, size, dtype=np.uint32)
            alone = size // 9
            for side, mine in zip(low, (tokens[:-alone], tokens[alone:]), strict=True):
                with np.errstate(over="ignore"):
                    side[i] = (mine[:, None] * line_dedup.factors(10)[None, :]).min(axis=0)
        same = (low[0] == low[1]).reshape(2000, 10, line_dedup.PER_BAND).all(axis=2).any(axis=1)
        assert same.mean() > (0.99 if size > 9 else 0.985)


def test_long_lines_are_signed_whole(monkeypatch):
    line = " ".join(f"word{i}é" for i in range(400)).encode()
    whole = line_dedup.signatures([line, b"short", line], 10)
    monkeypatch.setattr(line_dedup, "PIECE", 200)
    assert (line_dedup.signatures([line, b"short", line], 10) == whole).all() and (whole[0] == whole[2]).all() and (whole[0] != whole[1]).any()


def test_repeated_lines_of_one_template(spark, monkeypatch):
    r = random.Random(3)
    texts = []
    for _ in range(150):  # near copies among lines that share bands without being like each other
        own = [f"word{i:02}" for i in range(60)]
        for at in r.sample(range(60), 4):
            own[at] = f"{r.randrange(10**6):06}"
        like = list(own)
        like[r.randrange(60)] = "changed"
        texts += [" ".join(own), " ".join(like)]
    for part in (signature_tree.PART_ROWS, 64):
        monkeypatch.setattr(signature_tree, "PART_ROWS", part)
        assert {x.doc_id: x.drop for x in line_dedup.repeated_lines(docs(spark, texts)).collect()} == {i: [0] for i in range(1, 300, 2)}


def test_large_classes_of_lines_are_cut_anew(spark, monkeypatch):
    """Lines that share bands without being like each other don't meet in all pairs."""
    r = random.Random(3)
    texts = []
    for _ in range(150):
        own = [f"word{i:02}" for i in range(60)]
        for at in r.sample(range(60), 12):
            own[at] = f"{r.randrange(10**6):06}"
        texts += [" ".join(own), " ".join([*own, "end"])]
    rows = []
    monkeypatch.setattr(signature_tree, "PART_ROWS", 64)
    monkeypatch.setattr(line_dedup, "links_of", lambda sets, *how: rows.append(sets.count()) or signature_tree.links_of(sets, *how))
    assert {x.doc_id: x.drop for x in line_dedup.repeated_lines(docs(spark, texts)).collect()} == {i: [0] for i in range(1, 300, 2)}
    assert 300 <= rows[0] <= 900


def test_repeated_lines_look_at_all_of_a_word(spark):
    start = "full story with photos at https://news.example.com/"
    texts = [start + "2021/05/council-votes-on-harbour-bridge", start + "1998/11/zoo-welcomes-twin-penguin-chicks"]
    assert line_dedup.repeated_lines(docs(spark, texts)).count() == 0


def test_keys_of_lines_meet_over_small_batches(spark):
    """As few keys leave a task by batches of 2 rows as by one batch."""
    own = spark.newSession()
    own.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", 2)
    texts = own.createDataFrame([(i, f"one line that all texts have\nand number {i} alone") for i in range(40)], "doc long, text string").coalesce(1)
    rows = line_dedup._signed(texts, 10, 4).collect()
    assert sum(r.kind == line_dedup.LINES for r in rows) == 80
    keys = np.frombuffer(b"".join(r.pairs for r in rows if r.kind == line_dedup.KEYS), dtype="<i8").reshape(-1, 2)[:, 0]
    assert len(keys) == len(set(keys.tolist()))
    assert [r for r in line_dedup._signed(texts.where("doc < 0"), 10, 4).collect()] == []
    wanted = {i: [0] for i in range(1, 40)}
    assert {r.doc: [k for k in r.drop if k == 0] for r in line_dedup.repeated_lines(texts, id_col="doc").collect() if 0 in r.drop} == wanted


def test_stages_take_small_batches_and_give_heap_back(spark):
    """A stage sends whole texts to Python in small batches, unless the session has a number of its own, and executors collect."""
    import corpus_pipeline

    def collected():
        return sum(b.getCollectionCount() for b in spark._jvm.java.lang.management.ManagementFactory.getGarbageCollectorMXBeans())

    def sizes(batches):
        for batch in batches:
            yield pa.RecordBatch.from_arrays([pa.array([batch.num_rows])], names=["n"])

    for chosen, most in ((None, 1_000), ("300", 300)):
        own = spark.newSession()
        if chosen:
            own.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", chosen)
        before = collected()
        corpus_pipeline.tokens(own, own.createDataFrame([(1, "a text")], "doc_id long, text string"), "")
        assert collected() > before
        assert own.range(0, 5_000, 1, 1).mapInArrow(sizes, "n long").agg({"n": "max"}).first()[0] == most


def test_language(spark):
    r = random.Random(2)
    en, fr = ["the cat sat on the mat and ran", "with some words of the house"], ["le chat est sur la maison et", "avec des mots de la ville où"]
    rows = [(i, " ".join(r.choice(en if i % 2 else fr) for _ in range(6)), "en" if i % 2 else "fr") for i in range(60)] + [(100, None, "en"), (101, "123 !?", "fr"), (102, "the house", None)]
    got = {x.doc_id: x for x in langid.identify(spark.createDataFrame(rows, "doc_id long, text string, lang string")).collect()}
    assert all(got[i].lang_pred == lang for i, _, lang in rows[:60]) and got[102].lang_pred == "en"
    assert got[100].lang_pred == got[101].lang_pred == "und" and got[100].score == 0 and all(0 <= x.score <= 1 for x in got.values())
    assert {i for i, x in got.items() if x.held_out} == {i for i, *_ in rows if __import__("zlib").crc32(str(i).encode()) % 5 == 0}
    none = spark.createDataFrame([(1, "a", None)], "doc_id long, text string, lang string")
    assert langid.identify(none).first().lang_pred == "und"


def test_language_models_in_tables(spark, monkeypatch):
    """A model too large for memory gives what one in memory gives, whether all, some or none of it is broadcast."""
    r = random.Random(5)
    letters = {"en": "etaoin shrdlu cmfwyp", "fr": "esaitn rulodc éàvqm", "ru": "оеаинт срвлкм дпуяы", "zh": "的一是不了 人我在有他"}
    rows = [(i, "".join(r.choice(letters[lang]) for _ in range(r.randrange(5, 200))), lang) for i in range(120) for lang in [r.choice(list(letters))]]
    rows += [(200, None, "en"), (201, "12 !", None), (202, "Straße ŋ 的 xyz", None), (203, "é", "fr"), (203, "é", "fr"), (None, "no id", "en"), (204, "", "")]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string")

    def results(model):
        return sorted((r.doc_id or -1, r.lang_pred, round(r.score, 9), round(r.nats or 0, 9), r.note) for r in langid.score(df.withColumn("note", F.lit("x")), model, keep=("note",)).collect())

    def identified():
        return sorted((r.doc_id or -1, r.held_out, r.lang_pred, round(r.score, 9), r.rejected) for r in langid.identify(df).collect())

    expected, whole = results(langid.train(df)), identified()
    monkeypatch.setattr(langid, "MOST_GRAMS", 10)
    model = langid.train(df)
    assert isinstance(model, langid.Tables)
    for cells in (4 * 5 * 300, 0):
        monkeypatch.setattr(langid, "MOST_CELLS", cells)
        assert results(model) == expected
    assert identified() == whole


def test_kneser_ney_sums_to_one():
    rows = [("x", g, n) for g, n in (("   a", 3), ("  ab", 2), (" aba", 2), ("abab", 1), ("bab ", 1), ("  a ", 1))]
    model = langid.Model(rows)
    letters = sorted({c for _, g, _ in rows for c in g[-1]})
    for context in ("   ", "  a", "zzz"):
        p = sum(np.exp(model.top.log_prob([np.array([ord(c)], dtype=np.uint32) for c in context + x])[0, 0]) for x in letters)
        assert 0.5 < p <= 1.0 + 1e-9


def test_quality(spark):
    good, bad = "plain words in a sentence, as usual.\nand another line of it.", "BUY!! NOW!! WIN!! CASH!!\nNOW!! NOW!! NOW!!"
    rows = [(i, f"{good if i % 2 else bad} {i}") for i in range(60)] + [(100, None), (101, "")]
    df = spark.createDataFrame(rows, "doc_id long, text string").withColumn("score", F.lit("clash"))
    labels = spark.createDataFrame([(i, i % 2, 0) for i in range(60)], "doc_id long, quality int, toxic int")
    got = {r.doc_id: r for r in quality_crf.classify(df, labels).collect()}
    assert all(got[i].predicted == i % 2 for i in range(60)) and len(got) == 62 and all(0 <= r.score <= 1 for r in got.values())
    kept = quality_crf.keep_good(df, labels)
    assert kept.columns == df.columns and {r.doc_id for r in kept.collect()} >= {i for i in range(60) if i % 2}
    assert quality_crf.classify(df, labels.limit(0)).first().score == 0.5


def test_forward_backward_by_enumeration():
    r = np.random.default_rng(3)
    emission, transition, first = r.normal(size=(7, 2)), r.normal(size=(2, 2)), np.array([0, 3, 4, 7])
    marginal, pair, log_z = quality_crf.forward_backward(emission, transition, first)
    want, want_pair, z_all = np.zeros((7, 2)), np.zeros((2, 2)), 0.0
    for a, b in zip(first, first[1:], strict=False):
        paths = [[(m >> k) & 1 for k in range(b - a)] for m in range(2 ** (b - a))]
        weights = [np.exp(sum(emission[a + k, s] for k, s in enumerate(p)) + sum(transition[x, y] for x, y in zip(p, p[1:], strict=False))) for p in paths]
        z_all += np.log(sum(weights))
        for p, w in zip(paths, weights, strict=True):
            for k, s in enumerate(p):
                want[a + k, s] += w / sum(weights)
            for x, y in zip(p, p[1:], strict=False):
                want_pair[x, y] += w / sum(weights)
    assert np.allclose(marginal, want) and np.allclose(pair, want_pair) and np.isclose(log_z, z_all)


def test_mixing(spark):
    r = random.Random(4)
    rows = [(i, " ".join(["w"] * r.randrange(1, 30)), s, 0) for i, s in enumerate(r.choices(["a", "b", None, "c"], [60, 20, 10, 3], k=300))] + [(900, None, "a", 0), (901, "", "d", 0), (5, "x y", "a", 0)]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string, taken long")
    got = mixing.report(df).collect()
    assert len(got) == len(rows)
    order = ["a", "b", "c", "d", None]
    size = {s: sum(len((t or "").split()) for _, t, x, _ in rows if x == s) for s in order}
    weight, left, target = {s: 1 + i % 3 for i, s in enumerate(order)}, float(sum(size.values())), {}
    todo = list(order)
    while True:
        share = left / sum(weight[s] for s in todo)
        full = [s for s in todo if share * weight[s] > 3 * size[s]]
        if not full:
            break
        for s in full:
            target[s] = 3.0 * size[s]
            left -= target[s]
            todo.remove(s)
    target |= {s: share * weight[s] for s in todo}
    by_size = {x.source_size: [] for x in got}
    for x in got:
        by_size[x.source_size].append(x)
        assert x.taken <= 3 * x.size
    for s in order:
        mine = by_size[size[s]]
        assert abs(mine[0].target - target[s]) < 1e-6 * max(1, target[s])
        assert abs(sum(x.taken for x in mine) - target[s]) <= 15
    again = mixing.report(df).collect()
    assert sorted(map(tuple, got)) == sorted(map(tuple, again))
    taken = mixing.mix(df)
    assert taken.columns == df.columns
    assert taken.agg(F.sum(mixing.word_count())).first()[0] == sum(x.taken for x in got)


def test_urls(spark):
    rules = spark.createDataFrame([("block", "com", "/en/"), ("allow", "example.com", "/en/7"), ("block", "b.example.com", "/"), ("allow", "org", "")], "verdict string, host string, path string")
    urls = ["http://x.example.com/en/7?q", "https://Example.COM/en/8", "http://b.example.com/en/7", "http://c.b.example.com", "http://example.com.evil.net/en/", "ftp://notcom/en/", None, "no scheme", "http://a.org?x", "http://a-example.com/en/7", "http://"]
    df = spark.createDataFrame(list(enumerate(urls)), "page_id long, url string").withColumn("verdict", F.lit(1))
    got = {r.page_id: (r.host, r.path, r.rule, r.verdict) for r in url_filter.judge(df, rules).collect()}
    assert got[0] == ("x.example.com", "/en/7", "example.com/en/7", "allow") and got[1] == ("example.com", "/en/8", "com/en/", "block")
    assert got[2][2] == "example.com/en/7" and got[3] == ("c.b.example.com", "", None, "allow")
    assert got[4][2] is None and got[5][2] is None and got[6] == got[7] == ("", "", None, "allow") and got[8][2:] == ("org", "allow")
    assert got[9][2] == "com/en/" and got[10][:2] == ("", "")
    assert url_filter.judge(df, rules.limit(0)).where("verdict != 'allow'").count() == 0


def test_licenses(spark):
    rows = [(0, "a/LICENSE", "The MIT License\nReleased under the MIT License."), (1, "a/b/x.py", "code only"), (2, "a/b/COPYING.txt", "This work is licensed under the GNU General Public License, version 3."), (3, "a/b/c/y.py", "nothing"), (4, "z/w.py", "// Licensed under the Apache License, Version 2.0.\nmain()"), (5, "z/v.py", None), (6, None, "plain"), (7, "a/q.py", "we speak of a license to drive")]
    got = {r.doc_id: (r.license, r.origin) for r in licenses.scan(spark.createDataFrame(rows, "doc_id long, path string, text string")).collect()}
    assert got == {0: ("MIT", "file"), 1: ("GPL-3.0", "inherited"), 2: ("GPL-3.0", "file"), 3: ("GPL-3.0", "inherited"), 4: ("Apache-2.0", "header"), 5: (None, None), 6: (None, None), 7: ("MIT", "inherited")}


def test_every_code_point_is_cut_like_the_library():
    want = tokenizer()
    points = [c for c in [*range(0x33480), *range(0xE0000, 0xE0200), 0x10FFFF] if not 0xD800 <= c < 0xE000]
    for before, after in (("", ""), ("a", "b"), ("1", "2"), (" ", "'s"), ("!", " ")):
        texts = ["".join(before + chr(c) + after for c in points[i : i + 4096]) for i in range(0, len(points), 4096)]
        for i, (ids, _) in enumerate(bpe._encoded(RANKS, texts)):
            assert np.frombuffer(ids, "<u4").tolist() == want.encode_ordinary(texts[i]), (before, after, hex(points[i * 4096]))


def test_lines_of_mixed_documents_differ(spark):
    good, bad = "plain words in a sentence, as usual.", "BUY!! NOW!! WIN!! CASH!!"
    rows = [(i, "\n".join([good] * (6 if i % 2 else 2) + [bad] * (1 if i % 2 else 6)) + f"\nline {i}") for i in range(80)]
    labels = spark.createDataFrame([(i, i % 2) for i in range(80)], "doc_id long, quality int")
    model = quality_crf.train(spark.createDataFrame(rows, "doc_id long, text string"), labels)
    lines = model.line_marginals("\n".join([good] * 4 + [bad] * 4))
    assert lines[:3].min() > 0.5 > lines[5:].max()
    assert len(quality_crf._spread(10)) == 10 and len(quality_crf._spread(100_000)) == quality_crf.MOST_LINES and quality_crf._spread(100_000)[-1] == 99_999


def test_inclusion_follows_the_odds(spark):
    """Thirty sources with the same documents: how often a size is taken is what was expected of it."""
    sizes = [1, 3, 9, 20, 45, 90] * 100
    rows = [(s * 1000 + i, " ".join(["w"] * n), f"s{s:03}") for s in range(30) for i, n in enumerate(sizes)]
    got = mixing.decide(spark.createDataFrame(rows, "doc_id long, text string, source string"))
    classes = got.groupBy("source", F.floor(F.log2(F.col("size").cast("double"))).alias("k")).agg(F.sum("size").alias("words"), F.count("*").alias("docs"), F.first("source_size").alias("source_size"), F.first("target").alias("target"))
    want = {(r.source, r.k): r.copies for r in mixing.expectations(classes).collect()}
    for r in got.groupBy("source", F.floor(F.log2(F.col("size").cast("double"))).alias("k")).agg(F.avg("copies").alias("copies"), F.first("target").alias("t"), F.first("source_size").alias("n")).groupBy("k", (F.col("t") / F.col("n")).alias("rate")).agg(F.avg("copies").alias("copies"), F.count("*").alias("sources")).collect():
        expected = np.mean([c for (s, k), c in want.items() if k == r.k and abs(_rate(s) - r.rate) < 1e-3])
        assert abs(r.copies - expected) < 0.05, (r.k, r.rate, r.copies, expected)
    assert len({round(c % 1, 3) for c in want.values()}) > 6


def _rate(source):
    """Weights 1, 2, 3 over 30 sources of one size: none is above three times its share."""
    return (1 + int(source[1:]) % 3) / 2


def brute_best(matcher, text):
    """The nearest template over all passages, each counted by itself."""
    words = [licenses._code.get(w, -1) for w in licenses._tokens(text)]
    best = (0.0, 0, "")
    for name, length, terms, weight in matcher.templates:
        by = dict(zip(terms.tolist(), weight.tolist(), strict=True))
        for s in range(max(0, len(words) - length) + 1):
            tf = {}
            for w in words[s : s + length]:
                tf[w] = tf.get(w, 0) + 1
            norm = sum((c * matcher.idf[w]) ** 2 if w >= 0 else c * matcher.other**2 for w, c in tf.items()) ** 0.5
            cosine = round(sum(c * matcher.idf[w] * by.get(w, 0.0) for w, c in tf.items() if w >= 0) / norm, 12) if norm else 0.0
            if (cosine, length) > best[:2] or (cosine, length) == best[:2] and name < best[2]:
                best = (cosine, length, name)
    return (best[2], best[0]) if best[0] >= licenses.THRESHOLD else (None, 0.0)


def test_licenses_against_every_passage():
    import time

    r = random.Random(6)
    matcher = licenses.Matcher(1000, np.array([r.randrange(900) for _ in licenses._vocabulary], dtype=float))
    phrases = [p for x in licenses.NOTICES.values() for p in x]
    texts = [None, "", "license", "?!", "license " * 300]
    for _ in range(60):
        words = r.choice(phrases).split()
        for _ in range(r.randrange(4)):
            words[r.randrange(len(words))] = r.choice(["authority", "other", "license", "the", "x"])
        texts.append(" ".join([*(r.choice(licenses._vocabulary + ["foo", "bar"] * 40) for _ in range(r.randrange(60))), *words, *(r.choice(["some", "the", "of"]) for _ in range(r.randrange(30)))]))
    got = matcher.best_of(texts)
    for text, (name, cosine) in zip(texts, got, strict=True):
        want = brute_best(matcher, text)
        assert name == want[0] and abs(cosine - want[1]) < 1e-9, text
    assert sum(name is not None for name, _ in got) > 30
    mit = licenses.NOTICES["MIT"][2].replace("permission", "authority")
    assert matcher.best(mit)[0] == "MIT"
    began = time.time()
    matcher.best("license " * 130_000)
    assert time.time() - began < 30
