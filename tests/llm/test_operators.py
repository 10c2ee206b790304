import hashlib
import random
import textwrap
import zlib
from collections import Counter

import numpy as np
from tilelake import _tokenizer_assets
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from tilelake.llm import byte_bpe, common, exact_dedup, license_scan, lm_score, mixing, near_dedup, quality_rules, token_counts, token_records, url_filter

RANKS = _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken")
FILE = _tokenizer_assets.path("byte_bpe_50k.json")
DOCS = "doc_id long, text string, lang string, source string, n_chars long"

LONG = " ".join(f"word{k} stands here" for k in range(4_000))
ODD = [
    (1, "One two three four five six seven.\nA line.\nA line.\n"),
    (2, "one two three four five six seven.\na line.\na line.\n"),
    (3, None),
    (4, ""),
    (5, " \t\n "),
    (6, "x" * 5000),
    (7, LONG),
    (8, LONG.upper()),
    (9, "Ünïcode été 漢字 🙂 <|endoftext|> it's so  far\r\n"),
    (9, "Ünïcode été 漢字 🙂 <|endoftext|> it's so  far\r\n"),
    (None, "Released under the MIT License."),
    (None, "one two three four five six seven.\na line.\na line.\n"),
    (12, "a"),
]


def rows(spark, texts):
    return spark.createDataFrame([(i, t, None, None, None) for i, t in texts], DOCS)


@pytest.fixture(scope="module")
def odd(spark):
    return rows(spark, ODD).repartition(3)


@pytest.fixture(scope="module")
def empty(spark):
    return rows(spark, [])


def fold(text):
    return "".join(c.lower() if "A" <= c <= "Z" else c for c in text or "")


def key(x):
    return tuple((v is None, v) for v in x)


def test_exact_dedup(odd, empty):
    for block in (20_000, 4096):
        got = exact_dedup.exact_duplicates(odd, block).collect()
        want = []
        for i, t in ODD:
            same = [j for j, u in ODD if fold(u) == fold(t)]
            keep = max((j for j in same if j is not None), default=None)
            want.append((i, keep, len(same), i == keep, hashlib.sha256(fold(t).encode()).hexdigest()))
        assert sorted(map(tuple, got), key=key) == sorted(want, key=key)
    assert exact_dedup.exact_duplicates(empty).count() == 0


CLASHES = ["_own", "_id", "_sha", "_lost", "_left", "_chosen", "_quality", "_maybe", "_spot", "_at", "_bucket", "_bits", "node", "name", "n"]


def test_clashing_columns(spark, odd):
    """Extra columns stay as they are, whatever they are called."""
    docs = odd.withColumns({c: F.lit(f"mine {c}") for c in CLASHES})
    poor = quality_rules.learn_rules({c: np.arange(60) for c in [*quality_rules.COUNTS, *quality_rules.EXTRA]}, np.arange(60) < 20)
    for kept in (
        exact_dedup.drop_exact_duplicates(docs),
        near_dedup.drop_near_duplicates(docs),
        mixing.select_mixed(docs, mixing.weight_table(spark), share=0.7),
        quality_rules.drop_poor(docs, poor),
    ):
        got = kept.collect()
        assert kept.columns == docs.columns and got and all(r[c] == f"mine {c}" for r in got for c in CLASHES)
    for f in (
        lambda d: token_counts.count_tokens(d, RANKS, _tokenizer_assets.PATTERN),
        license_scan.scan_licenses,
        lambda d: byte_bpe.bpe_round_trip(d, RANKS, _tokenizer_assets.PATTERN),
        lambda d: token_records.token_records(d, FILE),
        exact_dedup.exact_duplicates,
        near_dedup.near_duplicates,
    ):
        assert f(docs).count() == len(ODD)


def test_hot_keys_are_joined_apart(spark):
    rows_ = common.durable(spark.range(3000).selectExpr("if(id % 3 = 0, 7, id) AS k", "id AS v"))
    other = spark.range(4000).selectExpr("id AS k", "id * 2 AS w")
    for how in ("inner", "left"):
        got = common.join_apart(rows_, other.where("k < 2000"), ["k"], how, parts=10, bearable=20)
        want = rows_.join(other.where("k < 2000"), ["k"], how)
        assert sorted(map(tuple, got.select("k", "v", "w").collect()), key=str) == sorted(map(tuple, want.select("k", "v", "w").collect()), key=str)


def test_exact_dedup_drops(spark, odd):
    extra = odd.withColumn("name", F.lit(1)).withColumn("keep_id", F.lit("mine"))
    got = exact_dedup.drop_exact_duplicates(extra)
    assert got.columns == extra.columns
    assert sorted((r.doc_id for r in got.collect()), key=str) == sorted([2, 5, 6, 8, 9, 4, 12, None], key=str)


def test_block_names_are_collision_free(spark):
    rng = random.Random(3)
    texts = ["".join(rng.choice("ab") for _ in range(rng.randint(0, 12))) for _ in range(400)]
    frame = spark.createDataFrame(list(enumerate(texts)), "row_key long, text string")
    names = {r.row_key: (r.level, r.name) for r in exact_dedup.block_names(frame, 2).collect()}
    assert len(names) == 400
    for a in range(400):
        for b in range(a):
            assert (names[a] == names[b]) == (texts[a] == texts[b])


def brute_components(texts, percent):
    sets = {}
    for i, t in texts:
        w = (t or "").encode().lower().split()
        sets[i] = {tuple(w[k : k + 5]) for k in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set())
    root = {i: i for i in sets}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    ids = sorted(sets)
    for a in ids:
        for b in ids:
            if a < b and (both := len(sets[a] & sets[b])) and 100 * both >= percent * len(sets[a] | sets[b]):
                p, q = find(a), find(b)
                root[max(p, q)] = min(p, q)
    return {i: (len(sets[i]), find(i)) for i in sets}


@pytest.mark.parametrize("block", [4, 256])
def test_near_dedup(spark, block):
    rng = random.Random(5)
    base = [[rng.choice("abcdefghij") * 3 + str(rng.randint(0, 300)) for _ in range(80)] for _ in range(6)]
    texts = []
    for k in range(150):
        words = list(rng.choice(base))
        for _ in range(rng.choice([0, 0, 1, 1, 2, 3, 8])):
            words[rng.randrange(len(words))] = "new" + str(rng.randint(0, 999))
        texts.append((k, " ".join(words).upper() if k % 7 == 0 else "  ".join(words)))
    texts += [(200, None), (201, ""), (202, "short one"), (203, "Short\tONE"), (204, "short two")]
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in near_dedup.near_duplicates(rows(spark, texts), block=block).collect()}
    assert got == brute_components(texts, 85)


def test_near_dedup_odd(odd, empty):
    got = {(r.doc_id, r.component_id, r.kept) for r in near_dedup.near_duplicates(odd).collect()}
    assert {(1, 1, True), (2, 1, False), (7, 7, True), (8, 7, False), (9, 9, True), (None, None, True), (None, 1, False), (3, 3, True)} <= got
    assert near_dedup.near_duplicates(empty).count() == 0
    assert near_dedup.drop_near_duplicates(odd.withColumn("root", F.lit(1))).where("doc_id = 8").count() == 0


def test_sketch_estimates_similarity():
    rng = np.random.default_rng(2)
    pool = rng.integers(0, 1 << 63, 3000).astype(np.uint64)
    for share in (0.3, 0.8):
        common = int(2 * share / (1 + share) * 1000)
        a, b = pool[:1000], pool[1000 - common : 2000 - common]
        same = np.mean([(near_dedup.sketch(a, 64, s) == near_dedup.sketch(b, 64, s)).mean() for s in range(40)])
        assert abs(same - len(np.intersect1d(a, b)) / len(np.union1d(a, b))) < 0.04
    for n in (1, 2, 5, 63):
        assert (near_dedup.sketch(pool[:n], 64) != np.uint64(0xFFFFFFFFFFFFFFFF)).all()


def test_components(spark):
    links = spark.createDataFrame([(k, k + 1) for k in range(30)] + [(100, 101), (101, 102), (7, 7)], "a long, b long")
    got = {r.id: r.root for r in near_dedup.components(links).collect()}
    assert got == {k: 0 for k in range(31)} | {100: 100, 101: 100, 102: 100}


def test_bpe_round_trip(odd, empty):
    import tiktoken

    own = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=byte_bpe.coder(RANKS, _tokenizer_assets.PATTERN)[0].ranks, special_tokens={})
    want = []
    for i, t in ODD:
        ids = np.array(own.encode_ordinary(t or ""), "<u4")
        want.append((i, len(ids), hashlib.sha256(ids.tobytes()).hexdigest(), hashlib.sha256((t or "").encode()).hexdigest()))
    got = byte_bpe.bpe_round_trip(odd, RANKS, _tokenizer_assets.PATTERN, keep_ids=True, keep_text=True).collect()
    assert sorted((tuple(r)[:4] for r in got), key=key) == sorted(want, key=key)
    # Two rows have no doc_id, so texts are compared with their ids as a whole.
    assert sorted(((r.doc_id, r.decoded) for r in got), key=key) == sorted(((i, t or "") for i, t in ODD), key=key)
    assert byte_bpe.bpe_round_trip(empty, RANKS, _tokenizer_assets.PATTERN).count() == 0


def test_token_records(spark, odd, empty):
    from tokenizers import Tokenizer

    library, start, want = Tokenizer.from_file(FILE), 0, []
    for i, t in sorted(ODD, key=lambda x: (x[0] is not None, x[0] or 0)):
        ids = np.array([*library.encode(t or "", add_special_tokens=False).ids, 0], "<u4")
        want.append((i, len(ids), zlib.crc32(ids.tobytes())))
    manifest = token_records.write_records(odd, FILE, common.shared_folder(spark), 3)
    got = token_records.read_records(manifest, keep_ids=True).orderBy("start").collect()
    assert [r.doc_id for r in got] == [w[0] for w in want]
    assert sorted((tuple(r)[0], r.n_tokens, r.ids_crc32) for r in got if r.doc_id) == sorted(w for w in want if w[0])
    for r in got:
        assert r.start == start and len(r.ids) == r.n_tokens
        start += r.n_tokens
    assert token_records.token_records(empty, FILE).count() == 0


def test_long_pretokens():
    """A word of any length is encoded as the library does, by a tree of its own."""
    import tiktoken

    ranks = byte_bpe.coder(RANKS, _tokenizer_assets.PATTERN)[0]
    own = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks.ranks, special_tokens={})
    rng = random.Random(4)
    for n in (255, 256, 257, 1000, 4097):
        for alphabet in ("a", "ab", "rinoglé", "etaoinshrdlu"):
            word = "".join(rng.choice(alphabet) for _ in range(n))
            assert np.frombuffer(ranks.encode_words([word.encode()])[0], "<u4").tolist() == own.encode_ordinary(word)
    assert len(ranks.encode_words([b"x" * 300_000])[0]) == 4 * len(own.encode_ordinary("x" * 300_000))


def test_piece_coder_cuts(spark):
    """White space of every kind, at every place, gives the library's ids."""
    import tiktoken
    from tokenizers import Tokenizer

    ranks, pieces = byte_bpe.coder(RANKS, _tokenizer_assets.PATTERN)
    own = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks.ranks, special_tokens={})
    library, (encode, _) = Tokenizer.from_file(FILE), token_records.library_coder(FILE)
    rng = random.Random(12)
    bits = ["word", "Été", "x.", "'s", "12", " ", " ", " ", "\n", "\n\n", "\t", "\u00a0", "漢字", "<|endoftext|>", "", "?!", "a"]
    texts = ["".join(rng.choice(bits) for _ in range(rng.randint(0, 12))) for _ in range(3000)]
    for text, ids in zip(texts, pieces.encode(texts), strict=True):
        assert np.frombuffer(ids, "<u4").tolist() == own.encode_ordinary(text)
    ids, starts = encode(pa.array(texts, pa.string()))
    for k, text in enumerate(texts):
        assert ids[starts[k] : starts[k + 1]].tolist() == library.encode(text, add_special_tokens=False).ids


def test_hot_doc_ids_have_shards_of_their_own(spark):
    docs = rows(spark, [(5, f"text {k}") for k in range(300)] + [(None, f"none {k}") for k in range(300)] + [(k, "x") for k in range(300)])
    plan = token_records.shards_of(docs, 12)
    shards = {(i, plan.of(i, c)) for i in (None, 4, 5, 6, 299) for c in range(50)}
    assert len({s for i, s in shards if i is None}) == 4 and len({s for i, s in shards if i == 5}) >= 3
    order = [[s for i, s in shards if i == d] for d in (None, 4, 5, 6, 299)]
    assert all(max(a) <= min(b) for a, b in zip(order, order[1:])) and max(map(max, order)) < plan.count
    got = token_records.token_records(docs, FILE, shards=12).orderBy("start").collect()
    assert len(got) == 900 and [r.doc_id is not None for r in got] == [False] * 300 + [True] * 600
    ids = [r.doc_id for r in got if r.doc_id is not None]
    assert ids == sorted(ids)


def test_damaged_records():
    record = bytearray(token_records.frame(token_records.pack(7, np.arange(50, dtype="<u4").tobytes())))
    doc_id, ids = token_records.unpack(token_records.unframe(record, 0)[0])
    assert doc_id == 7 and np.frombuffer(ids, "<u4").tolist() == list(range(50))
    for at in (0, 9, 20, len(record) - 1):
        bad = bytearray(record)
        bad[at] ^= 1
        with pytest.raises(ValueError):
            token_records.unframe(bad, 0)


def test_token_tree():
    pattern, count = token_counts.counter(RANKS, _tokenizer_assets.PATTERN)
    rng = random.Random(9)
    alphabet = ["the ", "word", "'re", "'", "r", "e", "  ", "\n", "\n\n", " 12", ",", "é", "漢", "\t", " "]
    some = lambda n: "".join(rng.choice(alphabet) for _ in range(n))
    for _ in range(300):
        tree = token_counts.TokenTree(some(rng.choice([0, 1, 5, 400])), pattern, count)
        for _ in range(6):
            a, b = sorted(rng.randint(0, len(tree.text)) for _ in "ab")
            if rng.random() < 0.5:
                b = min(b, a + 5)
            text, new = tree.text, some(rng.choice([0, 1, 3, 300]))
            tree.edit(a, b, new)
            assert tree.text == text[:a] + new + text[b:]
            parts = pattern.findall(tree.text)
            assert [x for block in tree.lengths for x in block] == list(map(len, parts))
            assert tree.total == sum(map(count, parts)) and tree.chars[1] == len(tree.text)


def test_token_counts(spark, odd, empty):
    got = token_counts.count_tokens(odd, RANKS, _tokenizer_assets.PATTERN).collect()
    assert len(got) == len(ODD) and all(r.n_tokens == r.n_tokens_edited for r in got if not r.n_edits)
    docs = rows(spark, [(1, "call +49 170 1234567 or mail a.b@c.org now " * 200)])
    docs = docs.withColumn("edits", F.array(F.struct(F.lit(0).alias("start"), F.lit(4).alias("end"), F.lit("Ring").alias("new"))))
    by_pattern = token_counts.count_tokens(docs, RANKS, _tokenizer_assets.PATTERN).first()
    given = token_counts.count_tokens(docs, RANKS, _tokenizer_assets.PATTERN, edits="edits").first()
    assert by_pattern.n_edits == 400 and (given.n_edits, given.n_recounted < 5) == (1, True)
    assert token_counts.count_tokens(empty, RANKS, _tokenizer_assets.PATTERN).count() == 0


def test_licenses(spark, odd, empty):
    got = {r.doc_id: r for r in license_scan.scan_licenses(odd).collect()}
    assert got[None].licenses in ("MIT", "") and got[3].n_matches == 0 and got[3].best_license is None
    text = "Some prose.\n" + license_scan.TEMPLATES[1][1].replace("hereby granted", "granted") + "\nreleased UNDER the (MIT) licence"
    near = license_scan.scan_licenses(rows(spark, [(1, text)])).first()
    assert near.best_license == "MIT-permission" and near.best_dice > 0.9 and {m.line for m in near.matches} == {0, 2}
    assert license_scan.scan_licenses(empty).count() == 0
    with pytest.raises(ValueError):
        license_scan.scan_licenses(odd, [("one", "word")])


def line_dice(line, template):
    a, b = set(license_scan.bigrams_of(line)), set(license_scan.bigrams_of(template))
    return 2 * len(a & b) / (len(a) + len(b))


def test_wrapped_and_embedded_licenses(spark):
    templates = dict(license_scan.TEMPLATES)
    prose = " ".join(f"word{k}" for k in range(80))
    wrapped = {n: "".join(f" * {x}\n" for x in textwrap.wrap(b, 78)) for n, b in templates.items()}
    texts = [f"/*\n{x}\n{wrapped[n]}*/\n{prose}\n" * 2 for n in templates for x in [prose + ".\n" + prose]]
    texts += [f"{prose} {b} {prose}\n{prose}" for b in templates.values()]
    got = {r.doc_id: r for r in license_scan.scan_licenses(rows(spark, list(enumerate(texts)))).collect()}
    for k, name in enumerate(templates):
        twice = [m for m in got[k].matches if m.license == name]
        # A line that reaches the threshold by itself stands for its notice.
        alone = any(license_scan.bigrams_of(x) and line_dice(x, templates[name]) >= 0.8 for x in wrapped[name].splitlines())
        assert len(twice) == 2 and all(m.dice >= 0.8 if alone else m.dice == 1.0 for m in twice)
        assert [(m.line, m.dice) for m in got[len(templates) + k].matches if m.license == name] == [(1, 1.0)]
    # Against all spans of a text whose notice lacks words and has others.
    rng = random.Random(2)
    for name in ("MIT-permission", "BSD-3-Clause"):
        words = [w for w in license_scan.words_of(templates[name]) if rng.random() > 0.05]
        words = [x for w in words for x in ([w, "odd"] if rng.random() < 0.04 else [w])]
        text = f"{prose} {' '.join(words)} {prose}"
        pairs = [" ".join(x) for x in zip(text.split(), text.split()[1:])]
        asked = set(license_scan.bigrams_of(templates[name]))
        dice = lambda u: 2 * len(u & asked) / (len(u) + len(asked))
        want = max(dice(set(pairs[a:b])) for a in range(len(pairs)) for b in range(a + 1, len(pairs) + 1))
        found = license_scan.scan_licenses(rows(spark, [(1, f"{prose}\n{prose}\n{prose}\n{prose}\n{text}")])).first()
        assert want >= 0.8 and found.best_license == name and found.best_dice == pytest.approx(want, abs=1e-6)


def test_license_gate_is_exact():
    """A unit that reaches the threshold holds a bigram of the gate, whatever bigrams it shares."""
    rng = random.Random(1)
    for _, body in license_scan.TEMPLATES:
        grams = license_scan.bigrams_of(body)
        needed = set(license_scan._needed(grams, 0.8))
        for _ in range(200):
            kept = [g for g in grams if rng.random() < 0.75]
            if kept and 2 * len(kept) / (len(kept) + len(grams)) >= 0.8:
                assert needed & set(kept)


def test_quality_counts():
    text = "a b c d e x a b c d e\nsame line here\n\nsame line here\n# $ |é \n"
    words = text.split(" ")
    got = dict(zip([*quality_rules.COUNTS, *quality_rules.EXTRA], quality_rules.measure(text), strict=True))
    tokens = [w for w in text.replace("\n", " ").split(" ") if w]
    hit = set()
    for a in range(len(tokens) - 4):
        for b in range(len(tokens) - 4):
            if a != b and tokens[a : a + 5] == tokens[b : b + 5]:
                hit |= {*range(a, a + 5), *range(b, b + 5)}
    many = ["a b c d e a b c d e", "a b c d e", None, "", text, "x " * 9, "\n\n \n", "Été 12 ÀB\tAB\n12"] * 2
    together = [list(map(int, r)) for r in zip(*quality_rules.measures(pa.array(many, pa.string())), strict=True)]
    assert together == [quality_rules.measure(t) for t in many]
    assert words and got["n_words"] == len(tokens) and got["word_chars"] == sum(map(len, tokens))
    assert (got["n_symbols"], got["n_dup_lines"], got["n_repeat_words"]) == (3, 1, len(hit))


def test_quality_rules(spark, odd, empty):
    rng = np.random.default_rng(4)
    n = 600
    counts = {c: rng.integers(50, 100, n) for c in [*quality_rules.COUNTS, *quality_rules.EXTRA]}
    bad = rng.random(n) < 0.3
    counts["n_symbols"] = np.where(bad, 90, 1)
    rules = quality_rules.learn_rules(counts, bad)
    assert rules and not [r for r in rules for c in r if c.feature not in quality_rules.RATIOS]
    frame = spark.createDataFrame([tuple(int(counts[c][i]) for c in counts) for i in range(50)], ", ".join(f"{c} long" for c in counts))
    rejected = [r[0] is not None for r in frame.select(quality_rules.verdict(rules)).collect()]
    assert rejected == bad[:50].tolist()
    judged = quality_rules.judged(odd, rules).collect()
    assert len(judged) == len(ODD) and not any(r.kept for r in judged if r.n_words < 10)
    clash = odd.withColumn("n_words", F.lit("mine")).withColumn("kept", F.lit(0))
    kept = quality_rules.drop_poor(clash, rules)
    assert kept.columns == clash.columns
    assert sorted((r.doc_id for r in kept.collect()), key=str) == sorted((r.doc_id for r in judged if r.kept), key=str)
    assert quality_rules.drop_poor(empty, rules).count() == 0
    no_labels = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    assert quality_rules.fit(odd, no_labels) == []


def test_urls(spark):
    urls = [None, "", "nothing", "http://ORG", "http://org/", "https://a.Example.org/en/12?x=/fr/#y", "http://example.org/es/x", "http://x.com/fr/1#", "http://com/de/", "http://notcom/de/", "ftp://a..com/fr/", "http://org/"]
    pages = spark.createDataFrame([(k, u, "rule") for k, u in enumerate(urls)], "page_id long, url string, rule string")
    got = {r.page_id: (r.host, r.path, r.rule, r.verdict) for r in url_filter.filter_urls(pages, url_filter.rule_table(spark, url_filter.PAGE_RULES)).collect()}
    assert got[0] == got[1] == got[2] == ("", "", None, "allow")
    assert got[3] == ("org", "", None, "allow") and got[4] == got[11] == ("org", "/", "org/", "allow")
    assert got[5] == ("a.example.org", "/en/12", "example.org/en/1", "block") and got[6][2:] == ("example.org/es/", "block")
    assert got[7][2] == "com/fr/" and got[8][3] == "block" and got[9][2] is None and got[10][2] == "com/fr/"
    none = url_filter.filter_urls(pages, url_filter.rule_table(spark, []))
    assert {r.verdict for r in none.collect()} == {"allow"} and none.count() == len(urls)


def brute_fill(tree, weights, total):
    """Water filling by repeated redistribution over nested dicts of supplies."""
    def supply(node):
        return sum(map(supply, node.values())) if isinstance(node, dict) else node

    def fill(node, amount, path):
        if not isinstance(node, dict):
            return {path: min(amount, node)}
        left, live, share = min(amount, supply(node)), dict(node), {}
        while live:
            rate = left / sum(weights.get(k, 1.0) for k in live)
            full = [k for k, v in live.items() if rate * weights.get(k, 1.0) >= supply(v)]
            if not full:
                share |= {k: rate * weights.get(k, 1.0) for k in live}
                break
            for k in full:
                share[k] = supply(live.pop(k))
                left -= share[k]
        return {k: v for c, n in node.items() for k, v in fill(n, share[c], (*path, c)).items()}

    return fill(tree, total, ())


def test_mixing_budgets(spark):
    tree = {"core": {"en": {"s1": 100, "s2": 5000}, "de": {"s3": 50}}, "extra": {"en": {"s4": 300, "s5": 20}, "fr": {"s6": 4000}}}
    leaves = spark.createDataFrame([(a, b, c, n) for a, x in tree.items() for b, y in x.items() for c, n in y.items()], "_domain string, _lang string, _source string, tokens long")
    named = [("domain", "core", 3.0), ("lang", "en", 4.0), ("lang", "de", 2.0), ("source", "s2", 2.0)]
    weights = mixing.weight_table(spark, named)
    for total in (10.0, 700.0, 3000.0, 9000.0, 99_999.0):
        got = {(r._domain, r._lang, r._source): r.budget for r in mixing.budgets(leaves, weights, total).collect()}
        want = brute_fill(tree, {n: w for _, n, w in named}, total)
        assert got == pytest.approx(want)


def test_mixing_selection(spark, odd, empty):
    rng = random.Random(8)
    texts = [(k, "w " * rng.randint(1, 60), rng.choice(["en", "de"]), f"src{rng.randint(0, 3)}", None) for k in range(3000)]
    docs = spark.createDataFrame(texts, DOCS)
    leaf = ["leaf_domain", "leaf_lang", "leaf_source"]
    for epochs in (1, 3):
        got = mixing.mixed(docs, mixing.weight_table(spark), share=0.7 * epochs, epochs=epochs)
        rows_ = got.collect()
        leaves = got.groupBy(*[F.col(c).alias(c[4:]) for c in leaf]).agg(F.sum("tokens").alias("tokens"))
        budget = {tuple(r)[:3]: r.budget for r in mixing.budgets(leaves, mixing.weight_table(spark), 0.7 * epochs * sum(r.tokens for r in rows_), epochs).collect()}
        assert len(rows_) == 3000
        for b in budget:
            own = [r for r in rows_ if tuple(r)[1:4] == b]
            taken = sum(r.tokens * r.copies for r in own)
            assert budget[b] - 1e-6 <= taken < budget[b] + 60 or taken == epochs * sum(r.tokens for r in own)
            assert max(r.copies for r in own) - min(r.copies for r in own) <= 1
    assert mixing.mixed(odd, mixing.weight_table(spark), share=0.5).count() == len(ODD)
    assert mixing.mixed(empty, mixing.weight_table(spark)).count() == 0
    assert mixing.select_mixed(docs, mixing.weight_table(spark), share=0.5).columns == docs.columns


def test_lm_learns_from_every_word(spark, monkeypatch):
    """Each word of each training text, its end too, is foretold once from windows of its own text, in one of the rounds."""
    texts = [f"Aa {k} " * 40 + " ".join(f"w{k}x{j}" for j in range(3000 * (k % 3))) for k in range(30)] + ["", None]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(3)
    want = Counter()
    for i, t in enumerate(texts):
        if not lm_score.held_out(i):
            tokens = [*lm_score.words_of((t or "").encode()), lm_score.END]
            want.update((at == 0, tuple(tokens[at : at + lm_score.WINDOW])) for at in range(0, len(tokens), lm_score.WINDOW))
    got, rounds, places, weights = Counter(), Counter(), [], {n: np.zeros(s, np.float32) for n, s in lm_score.SHAPES.items()}
    for r in lm_score.coded_texts(docs, RANKS).collect():
        words = [*filter(None, lm_score.pa.decompress(r.words, r.bytes, codec="zstd", asbytes=True).split(b"\n")), lm_score.END]
        own = lm_score.windows_of(*(r[c] for c in lm_score.BLOBS))
        assert r.windows == len(own.start) and sorted(np.concatenate([np.arange(a, a + n) for a, n in zip(own.start, own.length)]).tolist()) == list(range(len(own.word)))
        for a, n, first in zip(own.start.tolist(), own.length.tolist(), own.begins.tolist()):
            got[first, tuple(words[i] for i in own.word[a : a + n])] += 1
        rounds.update((lm_score.mixed(r.h + 1, len(own.start)) % lm_score.ROUNDS).tolist())
        # The sums of EM are those of each window by itself.
        post = np.random.default_rng(1).integers(0, 1024, (len(own.start), 2)).astype(float)
        spelt, brute = np.split(own.flat, np.cumsum(own.sizes)[:-1]), np.zeros((lm_score.subwords(RANKS) + 2, 2))
        for p, (a, n) in enumerate(zip(own.start, own.length)):
            for i in own.word[a : a + n]:
                np.add.at(brute, spelt[i], post[p])
        assert (lm_score.class_sums(post, own, len(brute)) == brute).all()
    assert got == want and sum(rounds.values()) == sum(want.values()) and set(rounds) == set(range(lm_score.ROUNDS))
    # A training step looks at the targets of whole windows: as many as there are words.
    seen = []
    monkeypatch.setattr(lm_score, "LEAST_STEPS", 1)
    monkeypatch.setattr(lm_score, "gradients", lambda w, x, real, *rest: seen.append(int(real.sum())) or (0.0, {n: np.zeros(s) for n, s in lm_score.SHAPES.items()}, x))
    monkeypatch.setattr(lm_score, "BATCH", 1)
    known = lm_score.Language(RANKS, *(np.ones((len(brute), lm_score.CLASSES), np.float32), *(np.full(len(brute), 0.5).astype(t) for t in (int, float, int, float, float)), np.empty(0), np.empty(0)), *[np.ones(len(brute))] * 5)
    lm_score.train_part(known, weights, [(own, np.arange(len(own.start)))])
    assert sum(seen) == len(own.word)


def test_lm_gradients():
    rng = np.random.default_rng(6)
    w = {n: rng.normal(size=s) * 0.3 for n, s in lm_score.SHAPES.items()}
    x = rng.normal(size=(2, lm_score.WINDOW, lm_score.CLASSES))
    real = rng.random((2, lm_score.WINDOW)) < 0.8
    first = rng.integers(0, lm_score.FIRSTS, real.shape)
    spot = np.sort(rng.choice(np.flatnonzero(real.ravel()), 60))
    later, chances = rng.integers(0, lm_score.LATERS, 60), rng.random((2, 60)) * 0.1
    rest = (real, first, spot, later, *chances)
    _, grad, dx = lm_score.gradients(w, x, *rest)

    def slope(a, at):
        kept, values = a[at], []
        for step in (1e-5, -1e-5):
            a[at] = kept + step
            values.append(lm_score.gradients(w, x, *rest)[0])
        a[at] = kept
        return (values[0] - values[1]) / 2e-5

    for name in ("Wq", "Wk", "Wv", "Wr", "Wo", "b", "near"):
        for _ in range(3):
            at = tuple(rng.integers(0, n) for n in w[name].shape)
            assert grad[name][at] == pytest.approx(slope(w[name], at), abs=1e-6)
    for _ in range(4):
        at = tuple(rng.integers(0, n) for n in x.shape)
        assert dx[at] == pytest.approx(slope(x, at), abs=1e-6)


def test_lm_scores(spark, empty):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text")
    odd = spark.createDataFrame([(90_001, None), (90_002, ""), (90_003, "x " * 3000), (None, "the of and")], "doc_id long, text string")
    got = lm_score.score_documents(docs.union(odd), RANKS).toPandas()
    texts = {r.doc_id: r.text for r in docs.union(odd).collect()}
    training = {}
    for i, t in texts.items():
        if zlib.crc32(str(i).encode()) % 10:
            for token in [*lm_score.words_of((t or "").encode()), lm_score.END]:
                training[token] = training.get(token, 0) + 1
    n, v = sum(training.values()), len(training)
    assert len(got) == len(texts)
    for r in got.itertuples():
        i = None if r.doc_id != r.doc_id else int(r.doc_id)
        tokens = [*lm_score.words_of((texts[i] or "").encode()), lm_score.END]
        base = sum(np.log10((training.get(t, 0) + 0.1) / (n + 0.1 * (v + 1))) for t in tokens)
        assert (r.n_tokens, r.n_known, r.train_tokens) == (len(tokens), sum(t in training for t in tokens), n)
        assert r.base_score == pytest.approx(base) and r.score < 0 and r.held_out == (zlib.crc32(str(i).encode()) % 10 == 0)
    held = got[got.held_out & (got.n_tokens > 20)]
    assert held.score.sum() > held.base_score.sum()
    assert lm_score.score_documents(empty, RANKS).count() == 0


@pytest.mark.parametrize("share", [16, 1 << 20])
def test_lm_is_the_model(spark, monkeypatch, share):
    """Every step of the model is a distribution, and scores are those of a plain reading of it, with or without the join."""
    fitted, fit = [], lm_score.fit
    monkeypatch.setattr(lm_score, "WORD_SHARE", share)
    monkeypatch.setattr(lm_score, "fit", lambda docs, ranks, out: fitted.append((fit(docs, ranks, out), out[0])) or fitted[0][0])
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select("doc_id", "text")
    got = {r.doc_id: r for r in lm_score.score_documents(docs, RANKS).collect()}
    model, counts = fitted[0]
    k, w = model.known, model.weights
    count = {bytes(r.word): r.c for r in counts.collect()}
    assert (share == 16) == (len(model.frequent) < len(count) // 10)

    starts = np.append(np.insert(lm_score.library(RANKS)[1], 0, False), True)
    # A cluster without members has nothing, all others have all of their chance.
    for sums in (np.bincount(k.first[starts], np.exp(k.log_first[starts])), np.bincount(k.later[~starts], k.p_later[~starts])):
        assert sums[sums > 0] == pytest.approx(1, abs=1e-4) and (sums > 0).any()
    for before in (17, 300, 4000):
        assert k.step(np.full(len(k.first), before), np.arange(len(k.first))).sum() == pytest.approx(1)
    numbers, sizes = lm_score.spelled(RANKS, list(count))
    begins = numbers[np.cumsum(sizes) - sizes]
    assert np.bincount(k.first[begins], list(count.values()), lm_score.FIRSTS) == pytest.approx(k.first_mass)

    softmax = lambda a: np.exp(a - a.max()) / np.exp(a - a.max()).sum()
    numbers_of = dict(zip(count, np.split(numbers, np.cumsum(sizes)[:-1]), strict=True))
    done = 0
    for r in docs.orderBy("doc_id").collect():
        tokens = [*lm_score.words_of((r.text or "").encode()), lm_score.END]
        if len(tokens) > 150:
            continue
        own = {t: numbers_of[t] if t in numbers_of else lm_score.spelled(RANKS, [t])[0] for t in tokens}
        want = 0.0
        for at, word in enumerate(tokens):
            begin = max(0, -(-(at + 1 - lm_score.WINDOW) // lm_score.STRIDE)) * lm_score.STRIDE
            x = np.array([k.vectors[own[tokens[i - 1]]].mean(0) if i else w["start"] for i in range(begin, at + 1)], float)
            q, keys, values = x[-1] @ w["Wq"], x @ w["Wk"], x @ w["Wv"]
            h = softmax(keys @ q + w["near"][: len(x)][::-1]) @ values + x[-1] @ w["Wr"]
            out = h @ w["Wo"] + w["b"]
            ids = own[word]
            cluster = k.first[ids[0]]
            chance = np.exp(k.log_first[ids[0]])
            gate = 1 / (1 + np.exp(-out[-1]))
            later = softmax(out[lm_score.FIRSTS : -1])
            for a, b in zip(ids, ids[1:]):
                step = gate * k.step(np.array([a]), np.array([b]))[0] + (1 - gate) * later[k.later[b]] * k.p_later[b]
                chance *= (1 - k.p_end[a]) * step
            chance *= 1 if word == lm_score.END else k.p_end[ids[-1]]
            lam = k.known_share[cluster]
            mixed = (1 - lam) * chance + lam * count.get(word, 0) / max(1, k.first_mass[cluster])
            want += np.log10(softmax(out[: lm_score.FIRSTS])[cluster] * mixed)
        assert got[r.doc_id].score == pytest.approx(want, rel=1e-4)
        training = zlib.crc32(str(r.doc_id).encode()) % 10 > 0
        novel = sum(count.get(t, 0) - training * tokens.count(t) <= 0 for t in tokens)
        assert got[r.doc_id].novel_share == pytest.approx(novel / len(tokens))
        done += 1
    assert done > 10


def test_pipeline(spark, tmp_path):
    import corpus_pipeline

    sf = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    for name, stage in corpus_pipeline.STAGES:
        before = docs
        stage(spark, docs, sf).write.parquet(str(tmp_path / name))
        docs = spark.read.parquet(str(tmp_path / name))
        if name != "tokens":
            assert docs.columns == before.columns
            assert docs.join(before, before.columns, "left_anti").count() == 0
        if name == "exact":
            texts = [(r.doc_id, fold(r.text)) for r in before.collect()]
            assert {r.doc_id for r in docs.collect()} == {max(i for i, u in texts if u == t) for _, t in texts}
        if name == "near":
            found = brute_components([(r.doc_id, r.text) for r in before.collect()], corpus_pipeline.NEAR_PERCENT)
            assert {r.doc_id for r in docs.collect()} == {root for _, root in found.values()}
    assert docs.count() == before.count() and corpus_pipeline.run(spark, sf).count() == docs.count()
