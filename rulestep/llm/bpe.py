"""Byte-pair encoding and decoding by batched merge rounds.

The distinct words of a batch are encoded together.  Their symbols stand in
one flat array with the number of the word beside each.  A round looks up all
neighbouring pairs at once by binary search over the sorted pair keys, finds
the lowest rank of each word, and joins that pair wherever it occurs in the
word, from the left without overlap; words without a known pair leave.  Since
every token of the vocabulary has one merge that makes it, and a merge only
uses tokens made by earlier ones, joining all occurrences at once gives what
one merge at a time gives; the loader checks this property.

The text part follows the vocabulary file: special tokens are cut out of the
raw text, the rest is put in NFC and in lower case, split by the file's
pattern, and each word's UTF-8 bytes become symbols, the last with the
end-of-word mark.  Frequent words are kept in a table of bounded size.
Characters that Python's Unicode tables do not know yet may be split otherwise.

Defined results: null and empty texts have no tokens; repeated rows are coded
alike; columns of the input stay, except those named like a result column.
"""

from __future__ import annotations

import hashlib
import json
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from rulestep.llm.common import arrow_schema, blocks, column_bytes, give_back, pass_through, table, with_schema

#: Words that a task keeps coded, and text bytes that it codes together.
KEPT_WORDS, BATCH_BYTES = 100_000, 2 << 20
SHIFT = 20  # ids are below 2^20

#: White space as the tokenizer's pattern language has it, the words of that pattern.
_SPACE = r"\t-\r \x85\xa0  -     　"
_WORD = r"'s|'t|'re|'ve|'m|'ll|'d|\p{L}+|\p{N}|[^" + _SPACE + r"\p{L}\p{N}]+"


def byte_signs() -> list[str]:
    """The printable sign that stands for each byte in byte-level vocabularies."""
    shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
    signs = {b: chr(b) for b in shown}
    for b in range(256):
        if b not in signs:
            signs[b] = chr(256 + len(signs) - len(shown))
    return [signs[b] for b in range(256)]


class Vocabulary:
    """Tables of one tokenizer file (BPE with a word end, byte-level signs)."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        model = spec["model"]
        ids = model["vocab"]
        end = model["end_of_word_suffix"] or ""
        self.tokens: list[str] = [""] * (1 + max([*ids.values(), *(t["id"] for t in spec["added_tokens"])]))
        for token, i in ids.items():
            self.tokens[i] = token
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        for token, i in self.special.items():
            self.tokens[i] = token
        signs = byte_signs()
        self.first = np.array([ids[s] for s in signs], np.int64)
        self.last = np.array([ids[s + end] for s in signs], np.int64)
        pairs = [m if isinstance(m, list) else m.split(" ") for m in model["merges"]]
        left, right = (np.array([ids[p[k]] for p in pairs], np.int64) for k in (0, 1))
        made = np.array([ids[a + b] for a, b in pairs], np.int64)
        key = left << SHIFT | right
        order = np.argsort(key, kind="stable")
        self.keys, self.ranks, self.made = key[order], order.astype(np.int64), made[order]
        rank_of = {int(m): r for r, m in enumerate(made)}
        if len(rank_of) != len(made) or any(rank_of.get(int(x), -1) >= r for r, p in enumerate(zip(left, right)) for x in p):
            raise ValueError("the merge list makes a token twice or uses one before it is made")

    def merge(self, words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """Token ids of all words in one array, and where each word starts in it."""
        data = np.frombuffer(b"".join(words), np.uint8)
        size = np.array([len(w) for w in words], np.int64)
        ends = np.cumsum(size)
        sym = self.first[data]
        full = size > 0
        sym[ends[full] - 1] = self.last[data[ends[full] - 1]]
        word = np.repeat(np.arange(len(words)), size)
        done_sym, done_word = [], []
        while len(sym):
            same = word[1:] == word[:-1]
            key = sym[:-1] << SHIFT | sym[1:]
            at = np.minimum(np.searchsorted(self.keys, key), len(self.keys) - 1)
            known = same & (self.keys[at] == key)
            rank = np.where(known, self.ranks[at], 1 << 40)
            # lowest rank of each word; a word's last symbol has no pair
            start = np.flatnonzero(np.concatenate(([True], ~same)))
            low = np.minimum.reduceat(np.append(rank, 1 << 40), start)
            going = low < 1 << 40
            nth = np.cumsum(np.concatenate(([True], ~same))) - 1
            stay = going[nth]
            if not stay.all():
                done_sym.append(sym[~stay])
                done_word.append(word[~stay])
            hit = np.flatnonzero(known & (rank == low[nth[:-1]]))
            if len(hit):
                # of hits that touch (equal symbols in a row) every other one counts, from the left
                run = np.cumsum(np.concatenate(([True], np.diff(hit) > 1))) - 1
                head = hit[np.flatnonzero(np.concatenate(([True], np.diff(hit) > 1)))]
                hit = hit[(hit - head[run]) % 2 == 0]
                sym[hit] = self.made[at[hit]]
                stay[hit + 1] = False
            sym, word = sym[stay], word[stay]
        sym = np.concatenate(done_sym) if done_sym else np.zeros(0, np.int64)
        word = np.concatenate(done_word) if done_word else np.zeros(0, np.int64)
        order = np.argsort(word, kind="stable")
        return sym[order], np.searchsorted(word[order], np.arange(len(words) + 1))


class Coder:
    """Splits texts into words and codes them, with a bounded table of coded words."""

    def __init__(self, path: str):
        import regex

        self.vocab = Vocabulary(path)
        self.find = regex.compile(_WORD).findall
        special = sorted(self.vocab.special, key=len, reverse=True)
        self.cut = regex.compile("(" + "|".join(map(regex.escape, special)) + ")").split if special else None
        self.kept: dict[str, tuple] = {}

    def words(self, text: str) -> list[str]:
        """Words; a special token appears as "\\x00" + its text (no word holds both)."""
        import unicodedata

        parts = self.cut(text) if self.cut and any(s in text for s in self.vocab.special) else [text]
        out: list[str] = []
        for i, p in enumerate(parts):
            if i % 2:
                out.append("\x00" + p)
                continue
            if not p.isascii():
                p = unicodedata.normalize("NFC", p).replace("Σ", "σ")  # lower case without regard to word ends
            out += self.find(p.lower())
        return out

    def learn(self, words: set[str]) -> None:
        if len(self.kept) + len(words) > KEPT_WORDS:
            self.kept = {w: self.kept[w] for w in words if w in self.kept}
        new = [w for w in words if w not in self.kept]
        plain = [w for w in new if not (w[0] == "\x00" and w[1:] in self.vocab.special)]
        ids, start = self.vocab.merge([w.encode() for w in plain])
        flat, tokens = ids.tolist(), self.vocab.tokens
        for w, i, j in zip(plain, start[:-1].tolist(), start[1:].tolist()):
            self.kept[w] = (flat[i:j], " ".join(map(str, flat[i:j])), " ".join([tokens[t] for t in flat[i:j]]))
        for w in set(new) - set(plain):
            i = self.vocab.special[w[1:]]
            self.kept[w] = ([i], str(i), tokens[i])


_FIELDS = {
    "n_tokens": (T.LongType(), pa.int64()),
    "ids": (T.ArrayType(T.IntegerType()), pa.list_(pa.int32())),
    "decoded": (T.StringType(), pa.string()),
    "ids_sha256": (T.StringType(), pa.string()),
    "decoded_sha256": (T.StringType(), pa.string()),
}


def encode(docs: DataFrame, path: str, *, text_col: str = "text", emit: tuple[str, ...] = ("n_tokens", "ids", "decoded")) -> DataFrame:
    """``docs`` with the columns of ``emit``: token ids, the text that they decode to, or digests of both.

    ``decoded`` is made from the ids' tokens, joined as the library joins the
    tokens of a file without a decoder.
    """
    schema = with_schema(docs, [T.StructField(n, _FIELDS[n][0]) for n in emit])
    target = arrow_schema(schema)

    def run(batches):
        coder = Coder(path)
        for batch in batches:
            data, offs = column_bytes(batch, text_col)
            for i, j in blocks(offs, BATCH_BYTES):
                out: dict[str, list] = {n: [] for n in emit}
                docs_words = [coder.words(data[offs[k] : offs[k + 1]].tobytes().decode("utf-8", "replace")) for k in range(i, j)]
                coder.learn(set().union(*docs_words))
                kept = coder.kept
                for ws in docs_words:
                    got = [kept[w] for w in ws]
                    if "n_tokens" in out:
                        out["n_tokens"].append(sum([len(g[0]) for g in got]))
                    if "ids" in out:
                        out["ids"].append(np.fromiter(chain.from_iterable([g[0] for g in got]), np.int32))
                    if "ids_sha256" in out:
                        out["ids_sha256"].append(hashlib.sha256(" ".join([g[1] for g in got]).encode()).hexdigest())
                    if "decoded" in out or "decoded_sha256" in out:
                        text = " ".join([g[2] for g in got])
                        if "decoded" in out:
                            out["decoded"].append(text)
                        if "decoded_sha256" in out:
                            out["decoded_sha256"].append(hashlib.sha256(text.encode()).hexdigest())
                yield pass_through(batch.slice(i, j - i), target, {n: pa.array(v, _FIELDS[n][1]) for n, v in out.items()})
            give_back()

    return docs.mapInArrow(run, schema)


def decode(coded: DataFrame, path: str, *, ids_col: str = "ids") -> DataFrame:
    """``coded`` with ``decoded``: the text of its token ids; null for null ids."""
    schema = with_schema(coded, [T.StructField("decoded", T.StringType())])
    target = arrow_schema(schema)

    def run(batches):
        tokens = Vocabulary(path).tokens
        for batch in batches:
            rows = batch.column(batch.schema.get_field_index(ids_col)).to_pylist()
            yield pass_through(batch, target, {"decoded": pa.array([None if r is None else " ".join([tokens[i] for i in r]) for r in rows], pa.string())})

    return coded.mapInArrow(run, schema)


def vocabulary_path(name: str = "word_bpe_49k.json") -> str:
    from rulestep import _tokenizer_assets

    return _tokenizer_assets.path(name)


def query(spark, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return encode(docs, vocabulary_path(), emit=("n_tokens", "ids_sha256", "decoded_sha256")).drop("text")
