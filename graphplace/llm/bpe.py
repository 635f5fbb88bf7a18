"""Byte-pair encoding by dynamic programming over prefixes, and decoding.

A prefix of a word has exactly one encoding, so it has one last token. For every prefix, an automaton gives the
tokens that end there; the last token is the one that is compatible with the last token of what stands before
it, that is, encoding the two together would leave just these two. Following the last tokens back from the end of the
word gives the ids. The work for a word is linear in its length times the number of tokens that end at a place.

Vocabulary files are read from a path (a parameter), never copied. Needed of the file: a BPE model in which token ids
follow merge order, an end-of-word suffix, and byte-level symbols; others raise ValueError.

Defined results: a null text counts as empty; an empty text has no tokens, and its digests are those of the empty
string. Special-token strings in a text become their own ids, as the tokenizers library does. Repeated rows give
repeated results; null ids pass through; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import json
import re
import unicodedata

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphplace.llm.common import documents, map_rows

#: Words kept in a worker's cache; it starts anew beyond that, and with every task.
CACHE_WORDS = 200_000
_END = "\x01"
#: Below this code point normalisation is plain lower-casing, and Python knows the same letters as the library.
_PLAIN_BELOW = "\u0180"


def vocabulary_path(name: str = "word_bpe_49k.json") -> str:
    from graphplace import _tokenizer_assets

    return _tokenizer_assets.path(name)


class PrefixEncoder:
    """Exact encoder for one vocabulary file."""

    def __init__(self, path: str):
        import ahocorasick
        from tokenizers import Tokenizer

        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        model = spec["model"]
        vocab, merges, suffix = model["vocab"], model["merges"], model["end_of_word_suffix"]
        if model["type"] != "BPE" or not suffix or model.get("dropout"):
            raise ValueError("a BPE model with an end-of-word suffix is needed")
        self.library = Tokenizer.from_file(path)
        self.token = {i: t for t, i in vocab.items()}
        self.head, self.tail, self.merged = {}, {}, {}
        first = len(vocab) - len(merges)
        for rank, pair in enumerate(merges):
            a, b = pair.split(" ") if isinstance(pair, str) else pair
            made = vocab[a + b]
            if made != first + rank:
                raise ValueError("token ids don't follow the order of merges")
            self.head[made], self.tail[made] = vocab[a], vocab[b]
            self.merged[vocab[a], vocab[b]] = made
        self.first = first
        self.matches = ahocorasick.Automaton()
        for t, i in vocab.items():
            body = t[: -len(suffix)] + _END if t.endswith(suffix) and len(t) > len(suffix) else t
            self.matches.add_word(body, (len(body), i))
        self.matches.make_automaton()
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.token |= {i: t for t, i in self.special.items()}
        if any(t["normalized"] or t["lstrip"] or t["rstrip"] or t["single_word"] for t in spec["added_tokens"]):
            raise ValueError("special tokens that are normalised or stripped are not supported")
        self.cut = re.compile("|".join(map(re.escape, self.special))) if self.special else None
        pattern = next(p["pattern"]["Regex"] for p in spec["pre_tokenizer"]["pretokenizers"] if p["type"] == "Split")
        # Below _PLAIN_BELOW the letters and numbers are spelt out, so that the faster standard module can be used.
        plain = {k: "".join(re.escape(chr(c)) for c in range(ord(_PLAIN_BELOW)) if unicodedata.category(chr(c))[0] == k) for k in "LN"}
        self.find = re.compile(re.sub(r"\\p\{([LN])\}", lambda m: plain[m[1]], pattern.replace(r"\s", r"\t-\r \x85\xa0"))).findall
        printable = [*range(33, 127), *range(161, 173), *range(174, 256)]
        hidden = iter(range(256, 512))
        self.symbol = [chr(b) if b in printable else chr(next(hidden)) for b in range(256)]
        self.pairs: dict[int, bool] = {}
        self.symbols = str.maketrans({chr(b): c for b, c in enumerate(self.symbol)})
        self.cache: dict[str, tuple[str, str]] = {}

    def compatible(self, left: int, right: int) -> bool:
        """Whether the texts of two tokens, put together, are encoded as these two."""
        if len(self.pairs) > 500_000:
            self.pairs.clear()
        fits = self.pairs[left << 20 | right] = self._compatible(left, right)
        return fits

    def _compatible(self, left: int, right: int) -> bool:
        # Undo the later of the two tokens' merges; a merge across the border that is due earlier forbids the pair.
        due = len(self.token) + self.first
        while True:
            across = self.merged.get((left, right))
            if across is not None and across < due:
                return False
            if left > right:
                if left < self.first:
                    return True
                due, left = left, self.tail[left]
            else:
                if right < self.first:
                    return True
                due, right = right + 1, self.head[right]

    def ids_of(self, piece: str) -> list[int]:
        """Ids of one pre-token (its characters, before the byte symbols)."""
        if not (piece.isascii() and piece.isprintable()):
            piece = piece.encode("utf-8").decode("latin-1").translate(self.symbols)
        end = len(piece) + 1
        last, sizes = [-1] * (end + 1), [0] * (end + 1)  # of every prefix: its last token and that token's length
        pairs, compatible = self.pairs, self.compatible
        for at, (size, token) in self.matches.iter(piece + _END):
            at += 1
            if last[at] < 0:
                if at != size:
                    before = last[at - size]
                    if before < 0:
                        continue
                    fits = pairs.get(before << 20 | token)
                    if not (compatible(before, token) if fits is None else fits):
                        continue
                last[at], sizes[at] = token, size
        ids = []
        while end:
            ids.append(last[end])
            end -= sizes[end]
        return ids[::-1]

    def _pieces(self, text: str) -> list[str]:
        if text.isascii() or max(text) < _PLAIN_BELOW:
            return self.find(text.lower())
        norm = self.library.normalizer.normalize_str(text)
        if max(norm, default="") < _PLAIN_BELOW:
            return self.find(norm)
        back = {c: b for b, c in enumerate(self.symbol)}
        return [bytes(back[c] for c in p).decode() for p, _ in self.library.pre_tokenizer.pre_tokenize_str(norm)]

    def _coded(self, piece: str) -> tuple[str, str]:
        ids = self.ids_of(piece)
        made = (" ".join(map(str, ids)), self.decode(ids))
        if len(self.cache) >= CACHE_WORDS:
            self.cache.clear()
        self.cache[piece] = made
        return made

    def encode(self, text: str | None) -> tuple[list[str], list[str]]:
        """Pieces of a text: their ids and their decoded forms, each joined by blanks."""
        text = text or ""
        coded: list[tuple[str, str]] = []
        at, get, make = 0, self.cache.get, self._coded
        for hit in [*(self.cut.finditer(text) if self.cut and "<|" in text else ()), None]:
            part = text[at : hit.start()] if hit else text[at:]
            if part:
                coded += [get(p) or make(p) for p in self._pieces(part)]
            if hit:
                at = hit.end()
                coded.append((str(self.special[hit[0]]), hit[0]))
        return [x[0] for x in coded], [x[1] for x in coded]

    def forget(self) -> None:
        """Empty the caches, which only save time."""
        self.cache.clear()
        self.pairs.clear()

    def decode(self, ids: list[int]) -> str:
        """The text of ids: tokens joined by blanks, as the library does for a file without a decoder."""
        return " ".join([self.token[i] for i in ids])


_encoders: dict[str, PrefixEncoder] = {}


def encoder(path: str) -> PrefixEncoder:
    if path not in _encoders:
        _encoders[path] = PrefixEncoder(path)
    return _encoders[path]


def encode(docs: DataFrame, path: str | None = None, with_ids: bool = False) -> DataFrame:
    """Token count and digests of every whole text; with_ids adds the ids (array) and the decoded text."""
    path = path or vocabulary_path()

    def make():
        enc = encoder(path)

        def work(cols):
            rows = []
            for doc_id, text in zip(*cols):
                ids, back = enc.encode(text)
                joined, text_back = " ".join(ids), " ".join(back)
                row = (doc_id, joined.count(" ") + 1 if joined else 0, hashlib.sha256(joined.encode()).hexdigest(), hashlib.sha256(text_back.encode("utf-8")).hexdigest())
                rows.append((*row, [int(x) for x in joined.split()], text_back) if with_ids else row)
            return rows

        return work

    more = ", ids array<int>, decoded string" if with_ids else ""
    return map_rows(docs.select(F.col("doc_id").cast("bigint"), "text"), make, f"doc_id bigint, n_tokens bigint, ids_sha256 string, decoded_sha256 string{more}", lambda: encoder(path).forget())


def op5_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return encode(documents(spark, sf_dir))
