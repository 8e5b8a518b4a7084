import hashlib
import random
import re
import unicodedata
import zlib
from collections import defaultdict

import numpy as np
import pytest

from rulestep.llm import bpe, language_id, line_dedup, media, unit_dedup

ODD = [None, "", "\n", " \n\t\n", "x", "é" * 20000, "word " * 30000, "\n".join(["a common line of text, long enough"] * 3), "ΑΣ Σας İ ﬁ é K", "it's we'll I'D can't 12 3½ \u0085  x --- ...!", "a\x1cb\x1fc \x00<|endoftext|> z<|startoftext|>", "aaaaaaaaaaaaa bbbbbbb", "\U0001f600\U0001f600 \U0001f1e6\U0001f1e7 日本語テキスト", "n_lines 'sé"]


def frame(spark, texts, ids=None, parts=3):
    rows = [(i, t, "mine") for i, t in zip(ids or range(len(texts)), texts)]
    return spark.createDataFrame(rows, "doc_id long, text string, n_lines string").repartition(parts)


# -- line deduplication ------------------------------------------------------


def lines_by_hand(rows, least=20, docs=3):
    def key(line):
        return re.sub(r"^[\x20\x09-\x0D]+|[\x20\x09-\x0D]+$", "", line).translate({c: c + 32 for c in range(65, 91)})

    where = defaultdict(list)
    for i, t in rows:
        for k in {key(x) for x in (t or "").split("\n")}:
            where[k].append(-(2**63) if i is None else i)
    out = []
    for i, t in rows:
        ls = (t or "").split("\n")
        keep = [x for x in ls if not (len(key(x)) >= least and len(where[key(x)]) >= docs and max(where[key(x)]) != (-(2**63) if i is None else i))]
        out.append((i, len(ls), len(ls) - len(keep), "\n".join(keep)))
    return sorted(out, key=str)


@pytest.mark.parametrize("array_bytes", [1 << 20, 0])
def test_lines(spark, array_bytes):
    rnd = random.Random(3)
    pool = [f"Line number {k} of the pool é" for k in range(40)] + ["short", "", "ÀÀÀÀÀÀÀÀÀÀÀÀÀÀÀÀÀÀÀ", "ÀÀÀÀÀÀÀÀÀÀÀÀÀÀÀÀÀÀÀÀ"]
    texts = ODD + ["\n".join(rnd.choice([" ", "", "\t"]) + (x.upper() if rnd.random() < 0.3 and x.isascii() else x) for x in rnd.choices(pool, k=rnd.randint(1, 8))) for _ in range(120)]
    ids = list(range(len(texts)))
    rnd.shuffle(ids)
    ids[5] = None
    df = frame(spark, texts, ids)
    got = line_dedup.dedup_lines(df, array_bytes=array_bytes, salts=3)
    assert got.columns == ["doc_id", "text", "n_lines", "n_dropped", "kept_text"]
    assert sorted(((r.doc_id, r.n_lines, r.n_dropped, r.kept_text) for r in got.collect()), key=str) == lines_by_hand(list(zip(ids, texts)))
    assert line_dedup.dedup_lines(df.limit(0), array_bytes=array_bytes).count() == 0


def test_perfect_hash():
    keys = np.unique(np.random.default_rng(1).integers(0, 2**63, 20000).astype(np.uint64))
    h = line_dedup.PerfectHash.build(keys)
    assert sorted(h.index(keys).tolist()) == list(range(len(keys)))
    sizes, bits = h.pack()
    assert (line_dedup.PerfectHash.unpack(sizes, bits).index(keys) == h.index(keys)).all() and len(bits) < len(keys)


# -- byte-pair encoding ------------------------------------------------------


def test_bpe_equals_library(spark):
    from rulestep import _tokenizer_assets
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("word_bpe_49k.json")
    lib = Tokenizer.from_file(path)
    rnd = random.Random(7)
    texts = ODD + ["".join(rnd.choice("abcdeeétthhinà ,.'s12\n") for _ in range(rnd.randint(1, 400))) for _ in range(150)] + ["".join(c for c in "".join(chr(rnd.choice([rnd.randint(1, 0x2FF), rnd.randint(0x370, 0x58F), rnd.randint(0x1E00, 0x2FFF), rnd.randint(0x3000, 0xD7FF)])) for _ in range(60)) if unicodedata.category(c) != "Cn") for _ in range(60)] + ["th" * 3000]
    got = {r.doc_id: r for r in bpe.encode(frame(spark, texts), path, emit=("n_tokens", "ids", "decoded", "ids_sha256", "decoded_sha256")).collect()}
    for i, t in enumerate(texts):
        want = lib.encode(t or "", add_special_tokens=False).ids
        text = lib.decode(want, skip_special_tokens=False)
        assert got[i].ids == want, (i, t[:80])
        assert got[i].decoded == text and got[i].n_tokens == len(want)
        assert got[i].ids_sha256 == hashlib.sha256(" ".join(map(str, want)).encode()).hexdigest()
        assert got[i].decoded_sha256 == hashlib.sha256(text.encode()).hexdigest()
    back = bpe.decode(spark.createDataFrame([([1, 2, 49407],), (None,), ([],)], "ids array<int>"), path).collect()
    assert back[0].decoded == lib.decode([1, 2, 49407], skip_special_tokens=False) and back[1].decoded is None and back[2].decoded == ""
    assert bpe.encode(frame(spark, texts).limit(0), path).count() == 0


# -- media -------------------------------------------------------------------


def adpcm_by_hand(block):
    value, index, out = int.from_bytes(block[:2], "little", signed=True), min(block[2], 88), []
    out.append(value)
    for b in block[4:]:
        for code in (b & 15, b >> 4):
            step = int(media.STEPS[index])
            diff = step >> 3
            for bit, part in ((4, step), (2, step >> 1), (1, step >> 2)):
                diff += part if code & bit else 0
            value = max(-32768, min(32767, value - diff if code & 8 else value + diff))
            index = max(0, min(88, index + [-1, -1, -1, -1, 2, 4, 6, 8][code & 7]))
            out.append(value)
    return out


def test_companding_and_adpcm():
    mu, law = media.mulaw_table(), media.alaw_table()
    assert (mu[0], mu[0x7F], mu[0x80], mu[0xFF], mu[0x70]) == (-32124, 0, 32124, 0, -120)
    assert (law[0xD5], law[0x55], law[0xAA], law[0x2A]) == (8, -8, 32256, -32256) and len(set(law.tolist())) == 256
    data = np.random.default_rng(5).integers(0, 256, 64 * 40).astype(np.uint8)
    assert media.decode_adpcm(data).tolist() == [adpcm_by_hand(bytes(data[i : i + 64])) for i in range(0, len(data), 64)]
    assert media.resample(np.array([0, 10, -10], np.int16)).tolist() == [0, 5, 10, 0, -10, -10]


def test_media_round_trip(spark):
    df = frame(spark, ODD + ["x" * 63, "x" * 64, "x" * 65, "x" * 64])
    rows = {r.doc_id: r for r in media.store_audio(df).collect()}
    for i, t in enumerate(ODD):
        raw = (t or "").encode()
        want = media.padded(raw)
        r = rows[i]
        assert len(want) % 64 == 0 and len(want) >= 64 and want.startswith(raw) and not want[len(raw) :].strip(b"\0")
        assert bytes(r.payload) == want and media.from_wave(bytes(r.media)) == (media.MULAW, want)
        assert (r.n_bytes, r.payload_bytes, r.media_bytes) == (len(raw), len(want), len(r.media)) and len(r.pcm) == 4 * len(want)
        assert r.payload_sha256 == hashlib.sha256(want).hexdigest() and r.tail_crc32 == zlib.crc32(want[-64:]) and r.media_sha256 == hashlib.sha256(bytes(r.media)).hexdigest()
        m = media.mulaw_table()[np.frombuffer(want, np.uint8)].astype(int)
        c = np.array([adpcm_by_hand(want[k : k + 64]) for k in range(0, len(want), 64)])
        a = media.alaw_table()[np.frombuffer(want, np.uint8)].astype(int)
        assert r.feature == f"mulaw:{(m * m).sum() // len(m)}:{abs(m).max()}:{((m[1:] < 0) != (m[:-1] < 0)).sum()};alaw:{(a * a).sum() // len(a)};adpcm:{(c * c).sum() // c.size}:{abs(c).max()}"
    assert rows[len(ODD) + 1].feature == rows[len(ODD) + 3].feature
    assert media.store_audio(df.limit(0)).count() == 0


# -- repeated units ----------------------------------------------------------


def units_by_hand(rows, unit):
    first, marks = {}, []
    for i, t in sorted(set(rows), key=lambda r: (-(2**63) if r[0] is None else r[0])):
        data = (t or "").encode()
        for pos, (a, b) in enumerate(unit_dedup._units(data, re.compile(unit_dedup._CUTS[unit]))):
            ws = data[a:b].lower().split()
            if ws:
                if tuple(ws) in first:
                    marks.append((i, pos, a, b, len(ws)))
                else:
                    first[tuple(ws)] = (i, pos)
    out = []
    for i, pos, a, b, n in sorted(marks, key=lambda m: (str(m[0]), m[1])):
        if out and out[-1][0] == i and out[-1][1] + 1 == pos:
            out[-1] = (i, pos, out[-1][2], b, out[-1][4] + n)
        else:
            out.append((i, pos, a, b, n))
    return sorted([(i, a, b, n) for i, _, a, b, n in out], key=str)


@pytest.mark.parametrize("unit", ["line", "paragraph"])
def test_units(spark, unit, monkeypatch):
    """Every later line or paragraph goes, whatever its length, also when blocks are small."""
    monkeypatch.setattr(unit_dedup, "BLOCK_BYTES", 2000)
    rnd = random.Random(11)
    shared = [" ".join(f"s{k}w{j}" for j in range(rnd.choice([1, 2, 6, 12]))) for k in range(9)]
    own = lambda: " ".join(f"w{rnd.random()}" for _ in range(34))
    gap = "\n" if unit == "line" else "\n \t\n\n"
    texts = [gap.join(x for _ in range(rnd.randint(1, 4)) for x in (rnd.choice(shared).title(), own())) + rnd.choice(["", gap]) for k in range(40)]
    rows = [(100 + k, t) for k, t in enumerate([None, "", "\n\n", "x", *texts])] + [(100, None), (130, texts[26])]
    df = spark.createDataFrame([(i, t, "c", 1, 2, 3) for i, t in rows], "doc_id long, text string, kept_text string, doc int, h int, spans int").repartition(3)
    got = unit_dedup.removals(df, unit=unit).collect()
    assert sorted(((r.doc, s.start, s.stop, s.words) for r in got for s in r.spans), key=str) == units_by_hand(rows[:-2], unit)
    kept = unit_dedup.dedup_units(df, unit=unit).collect()
    assert len(kept) == len(rows) and all((r.doc, r.h, r.spans) == (1, 2, 3) for r in kept)
    spans = {r.doc: r.spans for r in got}
    for r in kept:
        data = (r.text or "").encode()
        for s in reversed(spans.get(r.doc_id, [])):
            data = data[: s.start] + data[s.stop :]
        assert r.kept_text == data.decode()
    assert unit_dedup.removals(df.limit(0)).count() == 0


def test_passages_off_unit_borders(spark):
    """No window of 51 words that an earlier document holds stays whole, wherever a passage is cut."""
    rnd = random.Random(23)
    word = lambda: "".join(rnd.choice("bcdfgklmnprst") + rnd.choice("aeiou") for _ in range(rnd.randint(2, 4)))

    def prose(n, stops):
        return " ".join(word() + ("." if stops and rnd.random() < 0.15 else "") for _ in range(n))

    shorts = " Of. ".join(" ".join(word() for _ in range(20)) + "." for _ in range(5))
    passages = [shorts, prose(90, False), prose(300, True), prose(51, True), prose(60, True).replace(" ", "\n", 20)]
    rows = [(k, f"{prose(30, k % 2)} {p} {prose(30, k % 2)}") for k, p in enumerate(passages)]
    for k in range(40):
        ws = passages[k % 5].split(" ")
        cut = rnd.randint(0, max(0, len(ws) - 51))
        rows.append((100 + k, prose(rnd.randint(0, 40), True) + " " + " ".join(ws[cut : cut + rnd.randint(51, 120)]).upper() + " " + prose(40, True)))
    rows += [(200, "so " * 200), (201, prose(400, True))]  # repeats inside one text are no passages
    gone = {r.doc: r.spans for r in unit_dedup.removals(spark.createDataFrame(rows, "doc_id long, text string"), unit="paragraph").collect()}
    first, hit = {}, 0
    for i, t in rows:
        ws = [(m.start(), m.end(), m.group().lower()) for m in re.finditer(r"\S+", t)]
        for at in range(len(ws) - 50):
            key = tuple(w for _, _, w in ws[at : at + 51])
            if first.setdefault(key, i) != i:
                hit += 1
                assert any(s.start < ws[at + 50][1] and s.stop > ws[at][0] for s in gone.get(i, ())), (i, at)
    assert hit > 500 and not {*range(5), 200, 201} & set(gone)


# -- language ----------------------------------------------------------------


def test_language(spark):
    rnd = random.Random(2)
    parts = {"en": "the and ing tion of er", "de": "der und ung sch für ß", "es": "que ción los ñ a mente"}
    rows = []
    for k in range(600):
        lang = rnd.choice(list(parts))
        rows.append((k, " ".join(rnd.choice(parts[lang].split()) + rnd.choice(parts[lang].split()) for _ in range(rnd.randint(5, 60))), lang, 1.0))
    rows += [(k, t, None, 0.0) for k, t in enumerate(["123 ... 456", "", None, "\U0001f600", "x" * 100000], 1000)]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string, score double")
    model = language_id.fit(df.where("doc_id % 3 <> 1"), per_class=80, landmarks_per_class=12)
    got = {r.doc_id: r for r in language_id.identify(df, model).collect()}
    assert np.mean([got[k].lang_pred == lang for k, _, lang, _ in rows[:600] if k % 3 == 1]) > 0.97
    assert [got[k].lang_pred for k in (1000, 1001, 1002, 1003)] == ["und"] * 4 and got[1004].lang_pred in parts
    assert all(0 <= r.score <= 1 for r in got.values())
    assert language_id.fit(df.limit(0)) is None and {r.lang_pred for r in language_id.identify(df, None).collect()} == {"und"}


def test_presence_kernel_counts_common_grams():
    fold = language_id._lower_fold(list("abcdefgh"))
    texts = [b"abc abd", b"  ABC--abd!", b"hhhh", b""]
    offs = np.cumsum([0] + [len(t) for t in texts])
    p = language_id._presence(np.frombuffer(b"".join(texts), np.uint8), offs, fold)

    def grams(t):
        s = re.sub(r"[^a-h]+", "_", t.decode().lower())
        return {s[i : i + n] for n in (1, 2, 3) for i in range(len(s) - n + 1)}

    for i, t in enumerate(texts):
        for j, u in enumerate(texts):
            assert int((p[i] & p[j]).sum()) == len(grams(t) & grams(u))
