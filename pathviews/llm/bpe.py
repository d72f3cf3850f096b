"""Operator 1: byte-pair encoding and decoding in batched numpy merge rounds.

Null texts count as empty and give no tokens.  Blanks never reach a token of
this vocabulary, so a text is handled blank-separated piece by piece; each
different piece of a slice is encoded once.  Which later characters are letters,
digits or capitals is taken from the library's own splitter.  Repeated rows give repeated rows.
Columns other than the text are passed through untouched.
"""

from __future__ import annotations

import json
import sys
import unicodedata
from collections.abc import Iterator
from dataclasses import dataclass
from itertools import chain

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, IntegerType, StringType, StructField, StructType
from tokenizers import Tokenizer

from .common import documents
from .textscan import slices

NEVER = np.iinfo(np.int64).max
#: Separators of pieces: the white space of the vocabulary's own split rule.
BLANKS = regex.compile(r"[\t-\r \x85\xa0  -     　]+")
CONTROLS = regex.compile(r"[\x1c-\x1f]")  # blanks to str.split only
KEEP_PIECES = 500_000
SLICE = 4 << 20


def byte_symbols() -> list[str]:
    """The printable character that stands for each byte: itself where printable, else the next free one from 256 on."""
    plain = {*range(33, 127), *range(161, 173), *range(174, 256)}
    spare = iter(range(256, 512))
    return [chr(b) if b in plain else chr(next(spare)) for b in range(256)]


@dataclass
class Vocabulary:
    tokens: list[str]
    pair_keys: np.ndarray  # left * size + right, ascending
    pair_ranks: np.ndarray
    pair_merged: np.ndarray
    first_ids: np.ndarray  # of a byte within a word, then of a byte that ends it
    specials: dict[str, int]
    split: str
    lowered: bool
    whole_rounds: bool  # merging all places of a word's best pair at once is exact
    others: dict[str, str]  # characters (a class by ranges) that are letters or digits to `regex` but not to the library, by the class they leave
    folds: dict[int, str]  # lower case of characters that Python's tables lack

    @classmethod
    def load(cls, path: str) -> Vocabulary:
        """Read a tokenizer file of the BPE kind with word ends; it is small and read on the driver."""
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        vocab, suffix = spec["model"]["vocab"], spec["model"]["end_of_word_suffix"] or ""
        specials = {t["content"]: t["id"] for t in spec["added_tokens"]}
        every = {**vocab, **specials}
        size = max(every.values()) + 1
        tokens = [""] * size
        for t, i in every.items():
            tokens[i] = t
        pairs = [m if isinstance(m, list) else m.split(" ") for m in spec["model"]["merges"]]
        left, right = (np.array([vocab[p[i]] for p in pairs], np.int64) for i in (0, 1))
        merged = np.array([vocab[a + b] for a, b in pairs], np.int64)
        keys, ranks = left * size + right, np.arange(len(pairs))
        order = np.argsort(keys, kind="stable")
        made = np.full(size, -1, np.int64)
        np.maximum.at(made, merged, ranks)
        symbols = byte_symbols()
        ids = np.array([vocab[s] for s in symbols] + [vocab[s + suffix] for s in symbols], np.int64)
        rule = next(p["pattern"]["Regex"] for p in spec["pre_tokenizer"]["pretokenizers"] if p["type"] == "Split")
        whole = bool(np.all((made[left] < ranks) & (made[right] < ranks)))
        return cls(tokens, keys[order], ranks[order], merged[order], ids, specials, rule, "Lowercase" in json.dumps(spec["normalizer"]), whole, *later_characters(path))


def later_characters(path: str) -> tuple[dict[str, str], dict[int, str]]:
    """Where the library's character tables differ from ours: asked of its own splitter and normaliser, once, for characters unassigned in Python's tables."""
    library = Tokenizer.from_file(path)
    every = [chr(c) for c in range(sys.maxunicode + 1) if unicodedata.category(chr(c)) == "Cn"]
    others, folds = {}, {}
    for kind, beside in ((r"\p{L}", "a"), (r"\p{N}", "")):
        ours = regex.findall(kind, "".join(every))
        # a letter stays with the letter before it; a digit stands alone, where any other character stays with its like
        alone = [len(library.pre_tokenizer.pre_tokenize_str((beside or c) + c)) == 1 for c in ours]
        others[kind] = char_ranges([c for c, one in zip(ours, alone, strict=True) if one != bool(beside)])
    if library.normalizer is not None:
        lowered = library.normalizer.normalize_str("\0".join(every)).split("\0")
        folds = {ord(c): low for c, low in zip(every, lowered, strict=True) if low != c}
    return others, folds


def char_ranges(chars: list[str]) -> str:
    """The characters as ranges inside a regex class."""
    codes = np.array(sorted(map(ord, chars)), np.int64)
    if not len(codes):
        return ""
    cuts = np.flatnonzero(np.diff(codes) > 1)
    pairs = zip(codes[np.append(0, cuts + 1)].tolist(), codes[np.append(cuts, len(codes) - 1)].tolist(), strict=True)
    return "".join(f"\\U{a:08X}-\\U{b:08X}" for a, b in pairs)


def merge_words(words: list[bytes], v: Vocabulary) -> tuple[np.ndarray, np.ndarray]:
    """Token ids of many words, one after another, and the bounds of each word's ids."""
    size = len(v.tokens)
    lengths = np.array([len(w) for w in words], np.int64)
    flat = np.frombuffer(b"".join(words), np.uint8).astype(np.int64)
    ends = np.cumsum(lengths) - 1
    flat[ends] += 256
    symbols, owner = v.first_ids[flat], np.repeat(np.arange(len(words)), lengths)
    done_symbols, done_owner = [], []
    while len(symbols):
        rank = np.full(len(symbols), NEVER)
        merged = np.zeros(len(symbols), np.int64)
        if len(symbols) > 1:
            key = symbols[:-1] * size + symbols[1:]
            at = np.minimum(np.searchsorted(v.pair_keys, key), len(v.pair_keys) - 1)
            hit = (v.pair_keys[at] == key) & (owner[:-1] == owner[1:])
            rank[:-1][hit] = v.pair_ranks[at[hit]]
            merged[:-1][hit] = v.pair_merged[at[hit]]
        begins = np.flatnonzero(np.concatenate([[True], owner[1:] != owner[:-1]]))
        sizes = np.diff(np.append(begins, len(owner)))
        best = np.minimum.reduceat(rank, begins)
        over = np.repeat(best == NEVER, sizes)
        if over.any():
            done_symbols.append(symbols[over])
            done_owner.append(owner[over])
            live = ~over
            symbols, owner, rank, merged = symbols[live], owner[live], rank[live], merged[live]
            sizes, best = sizes[best != NEVER], best[best != NEVER]
            if not len(symbols):
                break
        chosen = np.flatnonzero(rank == np.repeat(best, sizes))
        if v.whole_rounds:  # of pairs that overlap, every second one from the left
            run = np.concatenate([[True], np.diff(chosen) > 1])
            start = np.repeat(np.flatnonzero(run), np.diff(np.append(np.flatnonzero(run), len(chosen))))
            chosen = chosen[(np.arange(len(chosen)) - start) % 2 == 0]
        else:
            chosen = chosen[np.concatenate([[True], owner[chosen][1:] != owner[chosen][:-1]])]
        symbols[chosen] = merged[chosen]
        keep = np.ones(len(symbols), bool)
        keep[chosen + 1] = False
        symbols, owner = symbols[keep], owner[keep]
    symbols, owner = np.concatenate(done_symbols or [np.zeros(0, np.int64)]), np.concatenate(done_owner or [np.zeros(0, np.int64)])
    order = np.argsort(owner, kind="stable")
    return symbols[order], np.searchsorted(owner[order], np.arange(len(words) + 1))


def ranges(starts: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """The numbers start, start+1, ... of each range, one range after another."""
    before = np.cumsum(sizes) - sizes
    return np.repeat(starts - before, sizes) + np.arange(int(sizes.sum()))


class Encoder:
    """Encodes texts; remembers pieces up to a bounded number of them."""

    def __init__(self, vocabulary: Vocabulary):
        self.v = vocabulary
        self.rule = self.exact = regex.compile(vocabulary.split + "| ")
        strange = "".join(vocabulary.others.values())
        self.strange = regex.compile(f"[{strange}]") if strange else None
        if strange:  # slower, so only for pieces that hold such a character
            exact = vocabulary.split
            for kind, chars in vocabulary.others.items():
                exact = exact.replace(kind, f"[{kind}--[{chars}]]") if chars else exact
            self.exact = regex.compile(exact + "| ", regex.V1)
        self.folded = regex.compile(f"[{char_ranges([chr(c) for c in vocabulary.folds])}]") if vocabulary.folds else None
        self.special = regex.compile("|".join(map(regex.escape, vocabulary.specials))) if vocabulary.specials else None
        self.forget()

    def forget(self) -> None:
        # a special token is known by a name with a blank in front, which no piece has
        self.known = {f" {i}": k for k, i in enumerate(self.v.specials.values())}
        self.ids = np.array(list(self.v.specials.values()), np.int32)
        self.starts, self.sizes = np.arange(len(self.ids)), np.ones(len(self.ids), np.int64)

    def pieces(self, text: str, plain: bool) -> list[str]:
        if not text.isascii():
            if not unicodedata.is_normalized("NFC", text):
                text = unicodedata.normalize("NFC", text)
            if self.v.lowered:
                text = text.replace("Σ", "σ")
            if self.folded and self.folded.search(text):
                text = text.translate(self.v.folds)
        if self.v.lowered:
            text = text.lower()
        return text.split() if plain else [p for p in BLANKS.split(text) if p]

    def parts(self, text: str, plain: bool) -> list[str]:
        """Pieces to encode, and names of special tokens that stand in the text."""
        out: list[str] = []
        at = 0
        for m in self.special.finditer(text):
            out += [*self.pieces(text[at : m.start()], plain), f" {self.v.specials[m.group()]}"]
            at = m.end()
        return out + self.pieces(text[at:], plain)

    def learn(self, fresh: list[str]) -> None:
        """Encode pieces together, each different word in them once."""
        joined = " ".join(fresh)
        strange = self.strange and not joined.isascii() and self.strange.search(joined)
        words = (self.exact if strange else self.rule).findall(joined)
        lookup = {w: i for i, w in enumerate(dict.fromkeys(words))}
        gap = lookup.get(" ", -1)
        order = np.fromiter(map(lookup.__getitem__, words), np.int64, len(words))
        real = [w.encode() for w in lookup if w != " "]
        ids, bounds = merge_words(real, self.v) if real else (np.zeros(0, np.int64), np.zeros(1, np.int64))
        starts, sizes = bounds[:-1], np.diff(bounds)
        if gap >= 0:
            starts, sizes = np.insert(starts, gap, 0), np.insert(sizes, gap, 0)
        ids = ids[ranges(starts[order], sizes[order])]
        piece = np.cumsum(order == gap)
        made = np.bincount(piece, weights=sizes[order], minlength=len(fresh)).astype(np.int64)
        self.known.update(zip(fresh, range(len(self.sizes), len(self.sizes) + len(fresh)), strict=True))
        self.starts = np.concatenate([self.starts, len(self.ids) + np.cumsum(made) - made])
        self.sizes = np.concatenate([self.sizes, made])
        self.ids = np.concatenate([self.ids, ids.astype(np.int32)])

    def encode(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts, and where each text's ids end."""
        whole = "".join(texts)
        plain = not CONTROLS.search(whole)
        cut = self.parts if self.special and self.special.search(whole) else self.pieces
        del whole
        split = [cut(t, plain) for t in texts]
        flat = list(chain.from_iterable(split))
        counts = np.array([len(s) for s in split], np.int64)
        del split
        fresh = set(flat).difference(self.known)
        if len(self.known) + len(fresh) > KEEP_PIECES:
            self.forget()
            fresh = set(flat).difference(self.known)
        if fresh:
            self.learn(list(fresh))
        at = np.fromiter(map(self.known.__getitem__, flat), np.int64, len(flat))
        sizes = self.sizes[at]
        total = np.concatenate([[0], np.cumsum(sizes)])
        return self.ids[ranges(self.starts[at], sizes)], total[np.cumsum(counts)]


def encode_texts(docs: DataFrame, vocabulary: Vocabulary, text: str = "text", out: str = "token_ids") -> DataFrame:
    """docs with a column of token ids in place of the text column."""
    names = [c for c in docs.columns if c not in (text, out)]
    shared = docs.sparkSession.sparkContext.broadcast(vocabulary)  # bounded: a vocabulary file

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = Encoder(shared.value)
        for batch in batches:
            for cut in slices(batch, text, SLICE):
                ids, ends = encoder.encode([t or "" for t in cut.column(cut.schema.get_field_index(text)).to_pylist()])
                made = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], ends]), pa.int32()), pa.array(ids))
                yield pa.RecordBatch.from_arrays([*(cut.column(cut.schema.get_field_index(n)) for n in names), made], names=[*names, out])

    schema = StructType([*(docs.schema[n] for n in names), StructField(out, ArrayType(IntegerType()))])
    return docs.select(*names, text).mapInArrow(run, schema)


def decode_ids(frame: DataFrame, vocabulary: Vocabulary, ids: str = "token_ids", out: str = "decoded") -> DataFrame:
    """frame with the texts of its token ids; special tokens are kept, tokens joined by blanks as this vocabulary has no decoder."""
    names = [c for c in frame.columns if c != out]
    shared = frame.sparkSession.sparkContext.broadcast(vocabulary.tokens)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        token = np.array(shared.value, dtype=object)
        for batch in batches:
            for at in range(0, batch.num_rows, 1000):
                cut = batch.slice(at, 1000)
                lists = cut.column(cut.schema.get_field_index(ids))
                bounds = np.concatenate([[0], np.cumsum(lists.value_lengths().fill_null(0).to_numpy(zero_copy_only=False))]).tolist()
                flat = lists.flatten().to_numpy()
                texts = [" ".join(token[flat[a:b]].tolist()) for a, b in zip(bounds, bounds[1:], strict=False)]
                yield pa.RecordBatch.from_arrays([*(cut.column(cut.schema.get_field_index(n)) for n in names), pa.array(texts, pa.string())], names=[*names, out])

    schema = StructType([*(frame.schema[n] for n in names), StructField(out, StringType())])
    return frame.select(*names).mapInArrow(run, schema)


def default_vocabulary() -> str:
    from pathviews import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def token_digests(docs: DataFrame, path: str | None = None) -> DataFrame:
    """Per row of docs (doc_id, text): number of tokens and the digests of its ids and of the text decoded from them."""
    v = Vocabulary.load(path or default_vocabulary())
    done = decode_ids(encode_texts(docs.select("doc_id", "text"), v), v)
    listed = F.concat_ws(" ", F.col("token_ids").cast("array<string>"))
    return done.select("doc_id", F.size("token_ids").cast("long").alias("n_tokens"), F.sha2(listed, 256).alias("ids_sha256"), F.sha2("decoded", 256).alias("decoded_sha256"))


def op1_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_digests(documents(spark, sf_dir))
