"""Byte-pair encoding with word ends: batched numpy merge rounds, and decoding.

A vocabulary file of the tokenizers library gives symbols and merges. Texts are normalised and cut
into words as that file asks; the distinct words of a batch lie symbol after symbol in one flat array.
In each round the pairs of all words are looked up by binary search in the sorted pair keys, every
word merges its lowest-ranked pair, and words without a pair leave the array. Results equal those of
the library for ids and decoded text.

Edge cases: null and empty texts have no ids and decode to the empty text; repeated rows get equal
results; special tokens spelled out in a text become their ids; an empty table gives no rows; other columns pass
through, except that one with the name of an added column is replaced.
"""

from __future__ import annotations

import json
import unicodedata
from collections.abc import Callable, Iterable

import numpy as np
import regex
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .arrow_rows import map_texts
from .common import read

#: Fixed values of the file format: the printable stand-ins of bytes start at 256 for those that have none.
PRINTABLE = [*range(ord("!"), ord("~") + 1), *range(0xA1, 0xAC + 1), *range(0xAE, 0xFF + 1)]
#: Fixed value: what counts as a word; white space is what the library's pattern engine takes for it.
WORD = regex.compile(r"'s|'t|'re|'ve|'m|'ll|'d|\p{L}+|\p{N}|[^\t-\r\x85\p{Z}\p{L}\p{N}]+")
#: Texts with a character outside these blocks are cut into words by the library itself.
ELSEWHERE = regex.compile(r"[^\x00-\u024f\u2010-\u2027]")
CACHE_WORDS = 300_000
NO_RANK = np.iinfo(np.int64).max


def default_vocabulary() -> str:
    from eventstates import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def byte_symbols() -> list[str]:
    out = [""] * 256
    for b in PRINTABLE:
        out[b] = chr(b)
    for k, b in enumerate(b for b in range(256) if not out[b]):
        out[b] = chr(256 + k)
    return out


class WordBpe:
    """Tables of one vocabulary; small enough to travel with the tasks (a few MB for 50,000 tokens)."""

    def __init__(self, spec: dict):
        model = spec["model"]
        kinds = [n["type"] for n in (spec.get("normalizer") or {}).get("normalizers", [])]
        if model["type"] != "BPE" or not model.get("end_of_word_suffix") or kinds != ["NFC", "Replace", "Lowercase"] or spec.get("decoder"):
            raise ValueError("a lower-casing BPE vocabulary with word ends and no decoder is expected")
        vocab: dict[str, int] = model["vocab"]
        self.end = model["end_of_word_suffix"]
        self.special = {t["content"]: t["id"] for t in spec.get("added_tokens", [])}
        size = 1 + max([*vocab.values(), *self.special.values()])
        self.tokens = [""] * size
        for token, k in [*vocab.items(), *self.special.items()]:
            self.tokens[k] = token
        symbols = byte_symbols()
        self.inner = np.array([vocab[s] for s in symbols], np.int64)
        self.last = np.array([vocab[s + self.end] for s in symbols], np.int64)
        self.base = size
        self._cutter = None
        self.cutter_spec = json.dumps(spec | {"added_tokens": [], "model": model | {"vocab": {s: vocab[s] for s in symbols}, "merges": []}})
        merges = [m.split(" ") if isinstance(m, str) else m for m in model["merges"]]
        left = np.array([vocab[a] for a, _ in merges], np.int64)
        right = np.array([vocab[b] for _, b in merges], np.int64)
        made = np.array([vocab[a + b] for a, b in merges], np.int64)
        rank = np.arange(len(merges))
        # a symbol that an earlier merge already uses may only be made one at a time, leftmost first
        used = np.full(size, NO_RANK)
        np.minimum.at(used, left, rank)
        np.minimum.at(used, right, rank)
        order = np.argsort(left * size + right, kind="stable")
        self.keys = (left * size + right)[order]
        self.rank, self.made, self.single = rank[order], made[order], (used[made] < rank)[order]

    @classmethod
    def load(cls, path: str | None = None) -> WordBpe:
        with open(path or default_vocabulary(), encoding="utf-8") as f:
            return cls(json.load(f))

    def merge(self, words: list[bytes]) -> list[np.ndarray]:
        """Ids of each word, as little-endian unsigned 32-bit integers."""
        out: list[np.ndarray] = [np.empty(0, "<u4")] * len(words)
        raw = np.frombuffer(b"".join(words), np.uint8)
        sizes = np.array([len(w) for w in words], np.int64)
        symbol = self.inner[raw]
        ends = np.cumsum(sizes)
        symbol[ends[sizes > 0] - 1] = self.last[raw[ends[sizes > 0] - 1]]
        word = np.repeat(np.arange(len(words)), sizes)
        while len(symbol):
            inside = word[1:] == word[:-1]
            key = symbol[:-1] * self.base + symbol[1:]
            at = np.minimum(np.searchsorted(self.keys, key), len(self.keys) - 1)
            found = inside & (self.keys[at] == key)
            rank = np.where(found, self.rank[at], NO_RANK)
            first = np.flatnonzero(np.r_[True, word[1:] != word[:-1]])
            # the pair that ends a word is no pair, so reduceat over the symbols' own pairs is enough
            lowest = np.minimum.reduceat(np.r_[rank, NO_RANK], first)
            done = lowest == NO_RANK
            if done.any():
                spans = np.r_[first, len(symbol)]
                for k in np.flatnonzero(done):
                    out[word[first[k]]] = symbol[spans[k] : spans[k + 1]].astype("<u4")
                stay = ~np.repeat(done, np.diff(spans))
                symbol, word = symbol[stay], word[stay]
                if not len(symbol):
                    break
                # words leave whole, and a word's last symbol begins no pair, so the found pairs stay aligned
                rank, at = np.r_[rank, NO_RANK][stay][:-1], np.r_[at, 0][stay][:-1]
                first = np.flatnonzero(np.r_[True, word[1:] != word[:-1]])
                lowest = lowest[~done]
            best = np.repeat(lowest, np.diff(np.r_[first, len(symbol)]))[:-1]
            hit = np.flatnonzero((rank == best) & (rank != NO_RANK))
            # of overlapping hits every other one, from the left; of a one-at-a-time merge only the first in its word
            run = np.flatnonzero(np.r_[True, np.diff(hit) > 1])
            nth = np.arange(len(hit)) - np.repeat(run, np.diff(np.r_[run, len(hit)]))
            new_word = np.r_[True, word[hit][1:] != word[hit][:-1]]
            hit = hit[np.where(self.single[at[hit]], new_word, nth % 2 == 0)]
            symbol[hit] = self.made[at[hit]]
            left = np.ones(len(symbol), bool)
            left[hit + 1] = False
            symbol, word = symbol[left], word[left]
        return out

    def encoder(self) -> Callable[[list[str]], list[bytes]]:
        """From texts to packed ids; words met before come from a cache of bounded size."""
        known: dict[str, bytes] = {}
        cut = regex.compile("(" + "|".join(regex.escape(s) for s in self.special) + ")") if self.special else None
        special = {s: np.array([k], "<u4").tobytes() for s, k in self.special.items()}

        def pieces(text: str) -> list[str]:
            if ELSEWHERE.search(text):
                return self.library_words(text)
            text = unicodedata.normalize("NFC", text).replace("Σ", "σ")
            return WORD.findall(text.lower())

        def encode(texts: list[str]) -> list[bytes]:
            cuts = []
            for text in texts:
                parts = cut.split(text) if any(s in text for s in special) else [text]
                cuts.append([(part, None) if part in special else (None, pieces(part)) for part in parts if part])
            if len(known) > CACHE_WORDS:
                known.clear()
            fresh = list({w: None for doc in cuts for _, ws in doc if ws for w in ws if w not in known})
            for k in range(0, len(fresh), 50_000):
                part = fresh[k : k + 50_000]
                known.update(zip(part, (ids.tobytes() for ids in self.merge([w.encode() for w in part])), strict=True))
            return [b"".join(special[mark] if mark else b"".join([known[w] for w in ws]) for mark, ws in doc) for doc in cuts]

        return encode

    def library_words(self, text: str) -> list[str]:
        """The library's own normalising and cutting: its Unicode tables differ from Python's beyond the Latin letters."""
        if self._cutter is None:
            from tokenizers import Tokenizer

            self._cutter = Tokenizer.from_str(self.cutter_spec)
            self._bytes = {ord(s): b for b, s in enumerate(byte_symbols())}
        words = self._cutter.pre_tokenizer.pre_tokenize_str(self._cutter.normalizer.normalize_str(text))
        return [bytes(map(self._bytes.__getitem__, map(ord, w))).decode() for w, _ in words]

    def __getstate__(self) -> dict:
        return self.__dict__ | {"_cutter": None}

    def decode(self, packed: bytes) -> str:
        """Without a decoder in the file the tokens stand one after the other, a space between them."""
        tokens = self.tokens
        return " ".join([tokens[k] for k in np.frombuffer(packed, "<u4").tolist()])


ENCODED = T.StructType([T.StructField("n_tokens", T.LongType()), T.StructField("ids", T.BinaryType())])
DECODED = T.StructField("decoded", T.StringType())


def encode_documents(df: DataFrame, text: str = "text", vocabulary: str | None = None, decoded: bool = False, keep_text: bool = False) -> DataFrame:
    """``df`` with ``n_tokens`` and ``ids`` (packed little-endian unsigned 32-bit), and ``decoded`` if asked."""
    tables = df.sparkSession.sparkContext.broadcast(WordBpe.load(vocabulary))

    def start() -> Callable[[list[str]], Iterable[tuple[tuple, int]]]:
        bpe = tables.value
        encode = bpe.encoder()

        def kernel(texts: list[str]) -> Iterable[tuple[tuple, int]]:
            for ids in encode(texts):
                back = (bpe.decode(ids),) if decoded else ()
                yield (len(ids) // 4, ids, *back), len(ids) + sum(map(len, back))

        return kernel

    return map_texts(df, text, T.StructType([*ENCODED.fields, *([DECODED] if decoded else [])]), start, keep_text)


def decode_documents(df: DataFrame, ids: str = "ids", vocabulary: str | None = None) -> DataFrame:
    """``df`` with ``decoded``, the text of the packed ids; null ids decode to the empty text."""
    tables = df.sparkSession.sparkContext.broadcast(WordBpe.load(vocabulary))

    def unpack(packed):
        import pandas as pd

        return pd.Series([tables.value.decode(bytes(p)) if p is not None else "" for p in packed], dtype=object)

    return df.withColumn("decoded", F.pandas_udf(unpack, T.StringType())(F.col(ids)))


def op4_word_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents").select("doc_id", "text")
    out = encode_documents(docs, decoded=True)
    return out.select("doc_id", "n_tokens", F.sha2("ids", 256).alias("ids_sha256"), F.sha2(F.col("decoded").cast("binary"), 256).alias("decoded_sha256"))
