import hashlib
import random

import numpy as np
import pytest

from sketchsim.llm import decontaminate, gbdt, pieces, pseudonyms, secrets, toxicity, urlrules

ODD = [(1, None), (2, ""), (3, "x"), (3, "x"), (None, "y"), (5, "long " * 40000)]


def test_pseudonyms_keep_format_and_links():
    text = "a.b@mail.example.com 4111 1111 1111 1111 GB82WEST12345698765432 2024-02-29 31/12/1999 10.0.0.1 +1 (555) 234-5678 123-45-6789"
    own = b"key"
    new, counts = pseudonyms.pseudonymise(text, own)
    assert all(counts[k] for k in ("email", "card", "iban", "date", "ipv4", "phone", "ssn"))
    assert not set(new.split()) & {"4111", "10.0.0.1", "2024-02-29", "123-45-6789"}
    assert pseudonyms.pseudonymise(new, own, back=True)[0] == text
    assert pseudonyms.pseudonymise(text, own)[0] == new and pseudonyms.pseudonymise(text, b"other")[0] != new
    digits = "".join(c for c in new.split(" GB")[0].split(" ", 1)[1] if c.isdigit())
    assert pseudonyms._luhn(digits) == 0
    same = "no 4111111111111112, 999.1.1.1, 2023-02-30 or v1.2.3"
    assert pseudonyms.pseudonymise(same, own)[0] == same


def test_dates_and_numbers_of_all_years_and_lands():
    for old in ("1899-05-05", "2100-01-01", "03.07.1888", "12/31/1850", "0171 2345678", "j\u00f6rg@m\u00fcller.de"):
        new, counts = pseudonyms.pseudonymise(f"x {old} y", b"k")
        assert sum(counts.values()) == 1 and new != f"x {old} y" and len(new) == len(old) + 4
        assert pseudonyms.pseudonymise(new, b"k", back=True)[0] == f"x {old} y"


def test_pseudonyms_against_plain_permutations():
    """What a whole-text scan finds equals what each value gives alone, and no two differ in one."""
    rng = random.Random(9)
    cards = {str(rng.randrange(10**14, 10**15)) for _ in range(200)}
    cards = [c + str(-pseudonyms._luhn(c + "0") % 10) for c in cards]
    alone = [pseudonyms._card(pseudonyms.Feistel(b"k"), c, False) for c in cards]
    assert len(set(alone)) == len(cards) and all(pseudonyms._luhn(c) == 0 for c in alone)
    assert pseudonyms.pseudonymise(" ; ".join(cards), b"k")[0] == " ; ".join(alone)


@pytest.mark.parametrize("size", [2, 7, 100, 1000])
def test_feistel_is_a_permutation(size):
    f = pseudonyms.Feistel(b"k")
    assert sorted(f.permute(x, size, "t") for x in range(size)) == list(range(size))


def test_pseudonymise_texts(make_docs):
    docs = make_docs([*ODD, (7, "card 4111111111111111")])
    out = pseudonyms.pseudonymise_texts(docs, b"key")
    assert out.schema == docs.schema
    beside = pseudonyms.pseudonymise_texts(docs, b"key", count_col="score")  # a column of that name is there already
    assert beside.columns == docs.columns and {r.doc_id: dict(r.score) for r in beside.collect()}[7] == {"card": 1}
    assert pseudonyms.pseudonymise_texts(make_docs([]), b"key").count() == 0
    got = {r.doc_id: r.text for r in out.collect()}
    assert got[1] is None and got[2] == "" and got[7] != "card 4111111111111111" and len(got[5]) == 200000


def brute_url(url):
    host = path = ""
    if url is not None and "://" in url:
        rest = url.split("://", 1)[1]
        cut = min([rest.find(c) for c in "/?#" if c in rest], default=len(rest))
        host = "".join(c.lower() if "A" <= c <= "Z" else c for c in rest[:cut])
        tail = rest[cut:]
        path = tail[: min([tail.find(c) for c in "?#" if c in tail], default=len(tail))]
    return host, path


def test_url_rules(spark):
    urls = [None, "", "x", "http://A.Example.NET/en/1?q#f", "http://b.net", "http://b.net/", "https://example.com/de/x", "http://notexample.com/de/x", "ftp://w.org/fr/", "http://cheap-pills.example.org/a?b=1", "a://b://c/d", "http://é.NET?x/"]
    rules = urlrules.UrlRules([(("w:cheap", "w:pills"), 1.0, 0.1)])
    for u in urls:
        host, path, rule, verdict = rules.judge(u)
        assert (host, path) == brute_url(u)
        assert (rule is None) <= (verdict in ("allow", "block"))
    assert rules.judge(urls[3])[2:] == ("example.net/en/", "allow") and rules.judge(urls[4])[2:] == (None, "allow")
    assert rules.judge(urls[5])[2:] == ("net/", "block") and rules.judge(urls[6])[2:] == ("example.com/de/", "block")
    assert rules.judge(urls[7])[2] is None and rules.judge(urls[8])[2:] == ("org/fr/", "allow") and rules.judge(urls[9])[2:] == (None, "block")
    df = spark.createDataFrame([(i, u) for i, u in enumerate(urls)], "page_id long, url string")
    assert urlrules.judge_urls(df, rules).count() == len(urls)
    wide = df.selectExpr("page_id", "url", "'x' AS host", "1 AS verdict")
    assert urlrules.judge_urls(wide, rules).columns == ["page_id", "host", "path", "rule", "verdict"]
    assert urlrules.judge_urls(df.where("page_id < 0"), rules).count() == 0
    labels = {r.url: r.label for r in urlrules.label_urls(df).collect()}
    assert labels["http://b.net/"] == "block" and labels["http://b.net"] == "allow" and labels["http://cheap-pills.example.org/a?b=1"] == "block"


def test_mined_verdicts_against_brute_force():
    """A rule fires where its tokens are a subset of the URL's."""
    rng = random.Random(3)
    words = ["w:a", "w:b", "h:x.org", "s:p", "q:k"]
    rules = urlrules.UrlRules([(tuple(sorted(rng.sample(words, rng.randint(1, 3)))), 1.0, 0.1) for _ in range(4)], given=())
    for _ in range(200):
        url = f"http://{rng.choice(['a', 'b', 'c', 'a-b'])}.{rng.choice(['x.org', 'y.org'])}/{rng.choice(['p', 'r'])}?{rng.choice(['k=1', 'm=2', ''])}"
        expected = any(set(needs) <= set(urlrules.tokens(url)) for needs, _, _ in rules.rules)
        assert rules.judge(url)[3] == ("block" if expected else "allow")


def test_combinations_are_mined(spark):
    """Two tokens that block only together, and a rule of four."""
    rows = [(f"http://a{i}.x.org/{p}?{q}=1", "block" if p == "de" and q == "ad" else "allow") for i in range(40) for p in ("de", "en") for q in ("ad", "id")]
    rows += [("http://k-l-m-n.z.org/", "block")] * 1 + [(f"http://{w}.z.org/{i}", "allow") for w in ("k-l-m", "l-m-n", "k-m-n", "k-l-n") for i in range(9)]
    rows += [(f"http://k-l-m-n.z.org/{i}", "block") for i in range(9)]
    rules = urlrules.mine_rules(spark.createDataFrame(rows, "url string, label string"), min_support=0.02)
    assert ("q:ad", "s:de") in [r[0] for r in rules.rules] and not any(r[0] in (("q:ad",), ("s:de",)) for r in rules.rules)
    assert any(set(r[0]) == {"w:k", "w:l", "w:m", "w:n"} for r in rules.rules)


def test_rules_are_mined(spark):
    rows = [(f"http://spam-farm.example.com/{i}", "block") for i in range(20)] + [(f"http://good{i}-farm.example.com/{i}", "allow") for i in range(60)]
    rules = urlrules.mine_rules(spark.createDataFrame(rows, "url string, label string"), min_support=0.05)
    assert ("w:spam",) in [r[0] for r in rules.rules] and rules.mined("http://spam.other.org/") and not rules.mined("http://farm.example.com/1")
    assert urlrules.mine_rules(spark.createDataFrame([], "url string, label string")).rules == []


def test_long_items_after_many_short_ones():
    """All of the first 400 items are short; long ones lose a fifth of their words."""
    rng = random.Random(6)
    items = [(i, " ".join("a%d_%d" % (i, k) for k in range(30))) for i in range(420)]
    long = [(1000 + i, ["l%d_%d" % (i, k) for k in range(n)]) for i, n in enumerate([200] * 6 + [400] * 6)]
    leaks = decontaminate.Leaks(items + [(i, " ".join(words)) for i, words in long])
    for i, words in long:
        gone = set(rng.sample(range(len(words)), len(words) // 5))
        text = " ".join(["x"] * 40 + [w for k, w in enumerate(words) if k not in gone] + ["y"] * 40)
        assert [m[0] for m in leaks.find(text)] == [i]


def test_leaks_against_brute_force(make_docs, spark):
    rng = random.Random(2)
    vocab = ["w%d" % i for i in range(400)]
    items = [(i, " ".join(rng.choice(vocab) for _ in range(rng.randint(8, 40)))) for i in range(20)] + [(90, None), (91, "too short"), (91, "too short"), (None, "no id at all to be found")]
    leaks = decontaminate.Leaks([(i, t or "") for i, t in items if i is not None])
    for _ in range(60):
        i, text = items[rng.randrange(20)]
        words = text.split()
        for _ in range(int(0.2 * len(words))):
            at = rng.randrange(len(words))
            words[at : at + 1] = rng.choice([["zz"], [], [words[at], "zz"]])
        doc = [rng.choice(vocab) for _ in range(50)] + words + [rng.choice(vocab) for _ in range(30)]
        d, _ = decontaminate.edit_distance_within([hash(w) for w in text.split()], [hash(w) for w in doc])
        found = {m[0]: m for m in leaks.find(" ".join(doc))}
        assert (i in found) and found[i][3] == d
    assert leaks.find(" ".join(vocab)) == [] and leaks.find("") == []
    docs = make_docs([*ODD, (7, "a b " + items[3][1].upper() + ", c")])
    bench = spark.createDataFrame(items, "item_id long, text string")
    got = decontaminate.find_leaks(docs, bench).collect()
    assert [(r.doc_id, r.item_id, r.first_word, r.distance) for r in got] == [(7, 3, 2, 0)]
    kept = decontaminate.keep_clean(docs, bench)
    assert kept.schema == docs.schema and kept.count() == 6
    assert decontaminate.find_leaks(make_docs([]), bench).count() == 0 and decontaminate.keep_clean(docs, bench.where("false")).count() == 7
    exact = decontaminate.find_leaks(make_docs([(1, "Too short!"), (2, "too short a text"), (None, "too short")]), bench).collect()
    assert sorted((r.doc_id or 0, r.item_id, r.n_words) for r in exact) == [(0, 91, 2), (1, 91, 2)]


def test_benchmark_in_blocks(make_docs, spark, monkeypatch):
    items = [(i, " ".join("i%d_%d" % (i, k) for k in range(12))) for i in range(6)]
    docs = make_docs([(i, "a " + t + " b") for i, t in items[:4]] + [(9, "nothing here")])
    monkeypatch.setattr(decontaminate, "BLOCK_CHARS", 150)
    bench = spark.createDataFrame(items, "item_id long, text string")
    assert sorted((r.doc_id, r.item_id) for r in decontaminate.find_leaks(docs, bench).collect()) == [(i, i) for i in range(4)]
    assert [r.doc_id for r in decontaminate.keep_clean(docs, bench).collect()] == [9]


def brute_base(text):
    """The base spans by plain loops over characters."""
    out, n = [], len(text)
    value = set("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/_.=-")
    names = ("password", "passwd", "secret", "token", "apikey", "api_key")
    low = "".join(c.lower() if c.isascii() else c for c in text)
    i = 0
    while i < n:
        got = None
        for name in names:
            if low.startswith(name, i) and got is None:
                j = i + len(name)
                j += j < n and text[j] in "\"'"
                while j < n and text[j] == " ":
                    j += 1
                if j < n and text[j] in ":=":
                    j += 1
                    while j < n and text[j] == " ":
                        j += 1
                    j += j < n and text[j] in "\"'"
                    k = j
                    while k < n and text[k] in value:
                        k += 1
                    if k > j:
                        got = (j, k)
        if got:
            if got[1] - got[0] >= 6:
                out.append((i, got[1], "assign"))
            i = got[1]
        else:
            i += 1
    for kind, head, chars, least in (("access", "AKIA", set("ABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789"), 20), ("hex", "", set("0123456789abcdef"), 24)):
        i = 0
        while i < n:
            j = i + len(head) if text.startswith(head, i) else -1
            k = j
            while 0 <= k < n and text[k] in chars:
                k += 1
            if j >= 0 and k > j:
                if k - i >= least:
                    out.append((i, k, kind))
                i = k
            else:
                i += 1
    return out


def test_secrets_brute_force(make_docs):
    hexes = "0123456789abcdef" * 3
    text = f"PASSWORD = 'abc' token: secret=longer99 AKIA{'A' * 16} x{hexes} api-key=abcdef API_KEY=abcdef \u00e9{hexes}"
    rng = random.Random(4)
    parts = ["token", "Api_Key", "APIKEY", "=", ":", " ", "'", '"', "abcdef", "x9", "AKIA", "A1B2C3D4E5F6G7H8", "deadbeef", "0123456789", "\u00df", "PASSWD", "\n", "-"]
    texts = [text] + ["".join(rng.choice(parts) for _ in range(rng.randint(0, 40))) for _ in range(300)]
    pair = secrets.fit_pair([], ["ordinary", "identifier_name", "another-word", "getHttpClient2"] * 20)
    assert pair.is_secret("x9Qf7ZbL0aPq3RtY8kVw") and not pair.is_secret("identifier_name_2")
    docs = make_docs([*ODD, *((100 + i, t) for i, t in enumerate(texts)), (8, "key x9Qf7ZbL0aPq3RtY8kVw end")])
    got = {r.doc_id: r for r in secrets.digests(secrets.scan_secrets(docs, pair)).collect()}
    order = {k: i for i, k in enumerate(secrets.KINDS)}
    for i, t in enumerate(texts):
        spans = sorted(brute_base(t), key=lambda x: (x[0], order[x[2]]))
        joined = ",".join(f"{k}:{s}:{e}" for s, e, k in spans)
        r = got[100 + i]
        assert r.base_sha256 == hashlib.sha256(joined.encode()).hexdigest()
        assert (r.n_assign, r.n_access, r.n_hex) == tuple(sum(x[2] == k for x in spans) for k in ("assign", "access", "hex"))
        assert {x for x in r.spans.split(",") if x and not x.startswith("markov")} == set(joined.split(",")) - {""}
    assert (got[100].n_assign, got[100].n_access, got[100].n_hex) == (2, 1, 2)
    assert got[8].spans == "markov:4:24" and got[1].base_sha256 == hashlib.sha256(b"").hexdigest()
    assert secrets.digests(secrets.scan_secrets(make_docs([]), pair)).count() == 0


def test_markov_on_what_base_spans_leave():
    taken = [(3, 5), (8, 12), (20, 22)]
    for lo in range(25):
        for hi in range(lo + 1, 25):
            free = [k for k in range(lo, hi) if not any(s <= k < e for s, e in taken)]
            assert [k for s, e in secrets._outside(taken, lo, hi) for k in range(s, e)] == free


def test_markov_rates_on_given_documents(spark):
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.01/{t}.parquet") for t in ("documents", "labels"))
    pair = secrets.fit_secrets(docs, labels)
    rng = random.Random(1)
    for n in (8, 12, 16, 32):
        for letters in ("abcdefghijklmnopqrstuvwxyz0123456789", "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz"):
            assert np.mean([pair.is_secret("".join(rng.choice(letters) for _ in range(n))) for _ in range(200)]) > 0.9
    rows = secrets.scan_secrets(docs, pair).collect()
    tokens = sum(len(secrets._TOKEN.findall(r.text)) for r in docs.select("text").collect())
    assert sum(s.kind == "markov" for r in rows for s in r.found) < 0.001 * tokens


def test_trees_by_walking():
    rng = np.random.default_rng(0)
    x = rng.uniform(size=(600, 4))
    y = ((x[:, 0] > 0.5) ^ (x[:, 2] > 0.3)).astype(float)
    model = gbdt.fit_trees(x[:400], y[:400])

    def walk(row):
        total = model.base
        for at in model.roots:
            while model.left[at] >= 0:
                at = model.left[at] + (row[model.feature[at]] > model.threshold[at])
            total += model.value[at]
        return total

    assert np.allclose([walk(r) for r in x[400:]], model.raw(x[400:]))
    assert ((model.score(x[400:]) > 0.5) == y[400:]).mean() > 0.95
    assert gbdt.fit_trees(np.empty((0, 4)), np.empty(0)).score(x[:1]) == pytest.approx(0.5)


def test_quality_held_out(spark, sf_dir, make_docs):
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.01/{t}.parquet") for t in ("documents", "labels"))
    trees = gbdt.fit_quality(docs, labels)
    rows = gbdt.score_quality(docs, trees).join(labels, "doc_id").where(gbdt.held_out()).select("score", "quality").collect()
    assert np.mean([(s >= 0.7) == (q == 1) for s, q in rows]) > 0.95
    odd = gbdt.score_quality(make_docs(ODD), trees).collect()
    assert len(odd) == 6 and all(0 <= r.score <= 1 for r in odd)
    assert gbdt.keep_good(make_docs(ODD), trees).columns == docs.columns[:3] + ["score"]


def test_ordinal_regression(make_docs):
    rng = random.Random(1)
    bags, grades = [], []
    plain = ["".join(rng.choice("etaoin") for _ in range(6)) for _ in range(60)]
    for i in range(300):  # words are letters only
        g = i % 3
        bags.append(dict.fromkeys({rng.choice(plain) for _ in range(20)} | {"bad" + rng.choice("wxyz") for _ in range(3 * g)}, 1))
        grades.append(g)
    model = toxicity.fit_ordinal(toxicity.Bags.of(bags), np.array(grades))
    assert (np.diff(model.cuts) >= 0).all()
    mean = [np.mean([model.exceed(" ".join(s)).sum() for s, g in zip(bags, grades, strict=True) if g == k]) for k in range(3)]
    assert mean[0] < mean[1] < mean[2]
    assert toxicity.score_toxicity(make_docs(ODD), model).count() == 6 and toxicity.score_toxicity(make_docs([]), model).count() == 0
    text = "badw badx " + plain[0]  # a plain sum over words and their beginnings
    x = sum(model.weights.get(f, 0.0) for w in set(text.split()) for f in (w + "$", *(w[:k] for k in range(3, min(8, len(w)) + 1))))
    x += model.length_weight * np.log(4)
    assert np.allclose(model.exceed(text), 1 / (1 + np.exp(-(x - model.cuts))))


def test_ordinal_likelihood_falls_to_a_direct_fit():
    """One feature, three grades: the cuts and the weight near those of plain descent."""
    rng = np.random.default_rng(0)
    bags, grades = [], []
    for _ in range(600):
        k = int(rng.integers(0, 2))
        bags.append({"common": 1, **({"signal": 1} if k else {})})
        grades.append(int((2 * k + rng.logistic() > np.array([0.5, 2.0])).sum()))
    grades = np.array(grades)
    model = toxicity.fit_ordinal(toxicity.Bags.of(bags), grades, epochs=60)
    share = [[float((grades[[("signal" in b) == s for b in bags]] > k).mean()) for k in (0, 1)] for s in (False, True)]
    got = [model.exceed("common"), model.exceed("common signal")]
    assert np.allclose(got, share, atol=0.12)


def test_toxicity_held_out(spark):
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.01/{t}.parquet") for t in ("documents", "labels"))
    model = toxicity.fit_toxicity(docs, labels)
    rows = toxicity.score_toxicity(docs, model).drop("toxic").join(labels, "doc_id").where(gbdt.held_out()).select("grade", "toxic").collect()
    assert np.mean([r.grade > 0 for r in rows if r.toxic]) > 0.5 and np.mean([r.grade == 0 for r in rows if not r.toxic]) > 0.9


def test_pieces_equal_the_library(make_docs):
    import sentencepiece

    path = pieces.default_model()
    data = open(path, "rb").read()
    ours, theirs = pieces.PieceModel(data), sentencepiece.SentencePieceProcessor(model_file=path)
    rng = random.Random(1)
    texts = ["".join(rng.choice("ab er in  th日\U0001f600\nxyzéß\t") for _ in range(rng.randint(0, 60))) for _ in range(300)]
    for t in texts:
        ids = ours.encode(t)
        assert ids == theirs.encode(t) and ours.decode(ids) == t
    at = data.find(b"\x18\x02", data.find(b"tok"))  # the model type, changed to unigram
    other = data[:at] + b"\x18\x01" + data[at + 2 :]
    ours, theirs = pieces.PieceModel(other), sentencepiece.SentencePieceProcessor(model_proto=other)
    for _ in range(200):
        t = "".join(rng.choice("etaoinshr") for _ in range(rng.randint(1, 25)))
        assert ours.encode(t) == theirs.encode(t)
    got = pieces.encode_texts(make_docs([*ODD, (7, "ab")])).collect()
    assert all(r.decoded_same for r in got) and len(got) == 7
    back = pieces.decode_ids(pieces.encode_texts(make_docs([(7, "ab cd")]))).first()
    assert back.text == "ab cd"
