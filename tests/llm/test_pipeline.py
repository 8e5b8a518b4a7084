import hashlib
import random

import corpus_pipeline as cp
from rulestep.llm import decontaminate
from tests.llm.test_native_ops import _shingles
from tests.llm.test_ngram_join import by_hand
from tests.llm.test_text_ops import lines_by_hand


def test_stages_equal_brute_force(spark, tmp_path):
    rnd = random.Random(8)
    parts = {"en": "the and ing tion of er re", "de": "der und ung sch für ß zu", "fr": "les eaux é que la ment oi"}

    def text(lang, n):
        p = parts[lang].split()
        return " ".join("".join(rnd.choice(p) for _ in range(rnd.randint(1, 3))) for _ in range(n))

    rows, shared, item = [], [text("en", 9) for _ in range(3)], text("en", 30)
    for k in range(160):
        lang = rnd.choice(list(parts))
        body = [text(lang, rnd.randint(8, 40)) for _ in range(rnd.randint(1, 4))]
        if k % 5 == 0:
            body.insert(0, rnd.choice(shared))
        if k % 20 == 7:
            body.append(item)
        rows.append((k, "\n".join(body), lang, "s", 0))
    for k in range(160, 200):
        src = rows[rnd.randrange(160)]
        w = src[1].split(" ")
        w[rnd.randrange(len(w))] = "changed"
        rows.append((k, " ".join(w) if k % 2 else src[1], src[2], "s", 0))
    rows += [(200, "123 456", "en", "s", 7), (201, None, "en", "s", 0), (202, "", None, "s", 0)]
    schema = "doc_id long, text string, lang string, source string, n_chars long"
    docs = spark.createDataFrame(rows, schema)
    docs.write.parquet(str(tmp_path / "documents.parquet"))
    spark.createDataFrame([(1, item)], "item_id long, text string").write.parquet(str(tmp_path / "benchmark.parquet"))

    one = cp.known_language(spark, docs, str(tmp_path)).collect()
    assert {r.doc_id for r in one} == set(range(200))
    texts = [(r.doc_id, r.text) for r in one]
    two = [(d, t) for d, _, n, t in lines_by_hand(texts) if not n or t.strip()]
    three = {d for d, _, c in by_hand(two, cp.WIDTH, cp.PERCENT) if d == c}
    bad = {d for d, t in two if d in three and len(_shingles(item) & _shingles(t)) * 100 >= decontaminate.CONTAINED * len(_shingles(item))}
    want = {d: t for d, t in two if d in three - bad}
    assert bad and len(want) < len(two)

    from rulestep import _tokenizer_assets
    from tokenizers import Tokenizer

    lib = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
    got = cp.run(spark, str(tmp_path)).collect()
    assert {r.doc_id for r in got} == set(want)
    for r in got:
        ids = lib.encode(want[r.doc_id], add_special_tokens=False).ids
        assert r.ids == ids and r.n_tokens == len(ids) and r.decoded_sha256 == hashlib.sha256(lib.decode(ids, skip_special_tokens=False).encode()).hexdigest()


def test_stages_keep_the_columns(spark, tmp_path):
    spark.createDataFrame([(1, "one two")], "item_id long, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    docs = spark.createDataFrame([], "doc_id long, text string, lang string, source string, n_chars long")
    for _, stage in cp.STAGES[:-1]:
        out = stage(spark, docs, str(tmp_path))
        assert out.columns == docs.columns and out.count() == 0


def test_unknown_languages_go_and_short_texts_stay(spark, tmp_path):
    rnd = random.Random(4)
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text", "lang", "source", "n_chars")
    foreign = [
        "Собака бежит по зелёному полю, а кошка спит на старом диване.",
        "今天天气很好，我们一起去公园散步，然后回家吃饭。",
        "Η γάτα κοιμάται στον καναπέ και ο σκύλος τρέχει στον κήπο.",
        "Dzisiaj rano pies sąsiada szczekał głośno, więc nikt nie mógł spokojnie spać w całym domu.",
        "Tänään aurinko paistaa kirkkaasti ja lapset leikkivät pihalla koko päivän ystäviensä kanssa.",
        "Hôm nay trời đẹp, chúng tôi cùng nhau đi dạo trong công viên rồi về nhà ăn cơm.",
        " ".join("".join(rnd.choices("bcdfghjklmnpqrstvwxz", k=7)) for _ in range(60)),
        '<div class="nav-bar" id="x12"><ul><li><a href="/img/px.gif?w=12">&nbsp;</a></li></ul></div>' * 3,
        "".join(rnd.choices("0123456789abcdef", k=600)),
        "𝒜𝓁𝓅𝒽𝒶 𝓉ℯ𝓍𝓉",
    ]
    clean = [" ".join(r.text.split()[:k]) for k in (2, 4, 8) for r in docs.where("text rlike '^[A-Z][a-z ,.]{60}'").orderBy("doc_id").limit(40).collect()]
    clean += ["De.", "A.\nAll rights reserved."]
    rows = [(10**6 + k, t, None, "s", 0) for k, t in enumerate(foreign)] + [(2 * 10**6 + k, t, None, "s", 0) for k, t in enumerate(clean)]
    judged = docs.union(spark.createDataFrame(rows, docs.schema)).persist()
    left = {r.doc_id for r in cp.known_language(spark, judged, str(tmp_path)).collect()}
    assert not [foreign[i - 10**6] for i in left if 10**6 <= i < 2 * 10**6]
    assert not [t for k, t in enumerate(clean) if 2 * 10**6 + k not in left]
    lost = [r.doc_id for r in docs.collect() if r.doc_id not in left and (r.text or "").strip()]
    assert len(lost) <= docs.count() // 1000
