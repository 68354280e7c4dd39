import hashlib

import numpy as np

from sketchsim.sources import features


def test_hashed_counts(spark):
    texts = [(1, "A b  a"), (2, "xy"), (3, "\U0001f600bc\U0001f600bc"), (1, "b\nc a"), (4, ""), (5, None), (6, "".join(map(chr, range(0x4E00, 0x4F80))))]
    df = spark.createDataFrame(texts, "vec_id long, text string")

    def brute(cut):
        out = {}
        for i, text in texts:
            for w in cut((text or "").lower()):
                at = int(hashlib.md5(w.encode()).hexdigest()[:13], 16) % 128
                out.setdefault(i, np.zeros(128))[at] += 1
        return {i: v / np.sqrt((v * v).sum()) for i, v in out.items()}

    words = {r.vec_id: np.array(r.vec) for r in features.hashed_words(df).collect()}
    grams = {r.vec_id: np.array(r.vec) for r in features.hashed_trigrams(df).collect()}
    for got, want in ((words, brute(lambda s: [w for w in s.split(" ") if w])), (grams, brute(lambda s: [s[i : i + 3] for i in range(len(s) - 2)]))):
        assert set(got) == set(want) and all(np.array_equal(got[i], want[i]) for i in want)


def test_hashed_counts_leave_no_row_a_word(spark):
    df = spark.createDataFrame([(1, "a b c")], "vec_id long, text string")
    for made in (features.hashed_words(df), features.hashed_trigrams(df)):
        assert "Generate" not in made._jdf.queryExecution().toString()
