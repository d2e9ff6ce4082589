"""BPE encoding and decoding with forced-boundary splitting.

Two neighbouring bytes that occur side by side in no vocabulary token can never
end up in one token, so a cut between them changes nothing: each fragment is
encoded on its own and the ids are concatenated.  White space occurs in no
token beside anything else, which makes every word a fragment; inside a word
the remaining forced cuts keep the fragments short.  A fragment's encoding does
not depend on its surroundings, so a bounded cache answers most of them.
"""

from __future__ import annotations

import hashlib
import json
import re
import unicodedata
from collections.abc import Callable
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import whole_text, without

# The white space at which texts are cut.
CUTS = b" \t\n\x0b\x0c\r"
#: Pre-tokens in a generation of a worker's cache, and words of texts that are not plain; it keeps this one and the last.
CACHE, WORDS = 80_000, 10_000
#: Texts of these characters only are the same under NFC and lowered alike by any Unicode version.
PLAIN = re.compile("[\\x09-\\x0d\\x20-\\x7e\\xa1-\\u02ff]*")
RESULT = "n_tokens bigint, ids binary, decoded binary"


def byte_alphabet() -> dict[str, int]:
    """Character to byte of byte-level vocabularies: printable Latin-1 stands for itself, the rest follows from U+0100."""
    shown = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    hidden = [b for b in range(256) if b not in shown]
    return {chr(b): b for b in shown} | {chr(256 + n): b for n, b in enumerate(hidden)}


def plain_classes(pattern: str) -> re.Pattern:
    """A pre-token pattern for plain texts: its letters and numbers (in brackets) spelled out, which re scans several times faster."""
    for kind in "LN":
        chars = "".join(re.escape(chr(c)) for c in range(0x21, 0x300) if unicodedata.category(chr(c)).startswith(kind))
        pattern = pattern.replace(f"\\p{{{kind}}}", chars)
    return re.compile(pattern)


def default_path() -> str:
    from treesieve import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


Encoded = tuple[bytes, bytes, int]


class Cache:
    """A bounded memory of two generations: what is asked for moves to the younger, the older is dropped whole."""

    def __init__(self, most: int) -> None:
        self.most = most
        self.now: dict = {}
        self.before: dict = {}

    def get(self, key):
        got = self.now.get(key)
        if got is None and (got := self.before.get(key)) is not None:
            self.put(key, got)
        return got

    def put(self, key, value) -> None:
        if len(self.now) >= self.most:
            self.before, self.now = self.now, {}
        self.now[key] = value


class Encoder:
    """One tokenizer file, as read by a worker."""

    def __init__(self, path: str) -> None:
        from tokenizers import Tokenizer
        from tokenizers.models import BPE

        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        self.whole = Tokenizer.from_file(path)
        self.whole.no_truncation()
        self.whole.no_padding()
        model = spec["model"]
        self.suffix = model.get("end_of_word_suffix") or ""
        self.special = [t["content"] for t in spec["added_tokens"]]
        self.last = self.whole.model
        merges = [tuple(m) if isinstance(m, list) else tuple(m.split(" ")) for m in model["merges"]]
        # inside a word no end mark is due
        self.inner = BPE(vocab=model["vocab"], merges=merges) if self.suffix else self.last
        self.alphabet = byte_alphabet()
        self.letter = [c for c, _ in sorted(self.alphabet.items(), key=lambda x: x[1])]
        pairs = self._pairs(model["vocab"])
        self.inside = bytes((a, b) in pairs for a in range(256) for b in range(256))
        for c in CUTS:
            assert not any((b, c) in pairs or (c, b) in pairs for b in range(256)), "white space inside a token"
        self.words, self.pieces = Cache(WORDS), Cache(CACHE)
        split = spec["pre_tokenizer"]["pretokenizers"][0]["pattern"]["Regex"]
        self.split = plain_classes(split)

    def _pairs(self, vocab: dict[str, int]) -> set[tuple[int, int]]:
        """The byte pairs that occur inside some token."""
        found = set()
        for token in vocab:
            codes = [self.alphabet.get(c) for c in token.removesuffix(self.suffix)]
            found.update(p for p in zip(codes, codes[1:], strict=False) if None not in p)
        return found

    def fragments(self, piece: bytes) -> list[str]:
        """A pre-token cut wherever the two bytes occur together in no token, in the vocabulary's letters."""
        inside, letter = self.inside, self.letter
        text = "".join([letter[c] for c in piece])
        cuts = [k for k in range(1, len(piece)) if not inside[piece[k - 1] << 8 | piece[k]]]
        if not cuts:
            return [text]
        return [text[a:b] for a, b in zip([0, *cuts], [*cuts, len(text)], strict=True)]

    def piece(self, text: str) -> Encoded:
        """Ids and tokens of a normalized pre-token: its fragments one by one, the last with the end mark."""
        got = self.pieces.get(text)
        if got is None:
            parts = self.fragments(text.encode())
            found = [t for part in parts[:-1] for t in self.inner.tokenize(part)] + self.last.tokenize(parts[-1])
            got = " ".join([str(t.id) for t in found]).encode(), " ".join([t.value for t in found]).encode(), len(found)
            if len(text) <= 256:
                self.pieces.put(text, got)
        return got

    def word(self, raw: bytes) -> Encoded:
        """Ids and tokens of the text between two white spaces, each joined by spaces, and their number."""
        text = raw.decode("utf-8", "replace")
        if "<" in text and any(s in text for s in self.special):
            whole = self.whole.encode(text, add_special_tokens=False)
            return " ".join(map(str, whole.ids)).encode(), " ".join(whole.tokens).encode(), len(whole.ids)
        if PLAIN.fullmatch(text):
            pieces = self.split.findall(text.lower())
        else:
            normal = self.whole.normalizer.normalize_str(text)
            pieces = [normal[a:b] for _, (a, b) in self.whole.pre_tokenizer.pre_tokenize_str(normal)]
        if len(pieces) == 1:
            return self.piece(pieces[0])
        found = [self.piece(p) for p in pieces]
        return b" ".join([x[0] for x in found]), b" ".join([x[1] for x in found]), sum([x[2] for x in found])

    def encode(self, raw: bytes) -> tuple[int, bytes, bytes]:
        """Number of tokens, ids and decoded text of a whole text."""
        text = raw.decode("utf-8", "replace")
        if PLAIN.fullmatch(text) and not ("<" in text and any(s in text for s in self.special)):
            known, piece = self.pieces.now.get, self.piece
            found = [known(p) or piece(p) for p in self.split.findall(text.lower())]
        else:
            found = self._by_word(raw)
        if not found:
            return 0, b"", b""
        ids, tokens, n = zip(*found, strict=True)
        return sum(n), b" ".join(ids), b" ".join(tokens)

    def _by_word(self, raw: bytes) -> list[Encoded]:
        words, found = self.words, []
        for w in raw.split():
            got = words.get(w)
            if got is None:
                got = self.word(w)
                if len(w) <= 256:
                    words.put(w, got)
            if got[2]:
                found.append(got)
        return found


@lru_cache(maxsize=4)
def encoder(path: str) -> Encoder:
    return Encoder(path)


def _in_slices(texts: pa.Array, of: Callable[[list[bytes]], pa.Array], kind: pa.DataType, rows: int = 64) -> pa.Array:
    """of() for a few texts at a time; what that took is given back, as an idle worker keeps what it holds."""
    whole = texts.cast(pa.binary())
    parts = [of(whole.slice(at, rows).to_pylist()) for at in range(0, len(whole), rows)]
    out = pa.concat_arrays(parts) if parts else pa.array([], kind)
    del whole, parts
    pa.default_memory_pool().release_unused()
    return out


def encoded(text: Column, path: str | None = None) -> Column:
    """struct(n_tokens, ids, decoded): ids in decimal joined by spaces, and the text they decode to."""
    path = path or default_path()

    def of(texts: list[bytes]) -> pa.Array:
        n, ids, decoded = zip(*[encoder(path).encode(x or b"") for x in texts], strict=True)
        return pa.StructArray.from_arrays([pa.array(n, pa.int64()), pa.array(ids, pa.binary()), pa.array(decoded, pa.binary())], ["n_tokens", "ids", "decoded"])

    @F.arrow_udf(RESULT)
    def run(texts: pa.Array) -> pa.Array:
        return _in_slices(texts, of, pa.struct([("n_tokens", pa.int64()), ("ids", pa.binary()), ("decoded", pa.binary())]))

    return run(text)


def digests(text: Column, path: str | None = None) -> Column:
    """struct(n_tokens, ids_sha256, decoded_sha256), for which ids and text need not leave the worker."""
    path = path or default_path()

    names = ["n_tokens", "ids_sha256", "decoded_sha256"]

    def of(texts: list[bytes]) -> pa.Array:
        sha = lambda x: hashlib.sha256(x).hexdigest()
        found = [(n, sha(i), sha(d)) for n, i, d in (encoder(path).encode(x or b"") for x in texts)]
        return pa.StructArray.from_arrays([pa.array(c) for c in zip(*found, strict=True)], names)

    @F.arrow_udf("n_tokens bigint, ids_sha256 string, decoded_sha256 string")
    def run(texts: pa.Array) -> pa.Array:
        return _in_slices(texts, of, pa.struct(list(zip(names, (pa.int64(), pa.string(), pa.string()), strict=True))))

    return run(text)


def encode_documents(docs: DataFrame, *, text_col: str = "text", path: str | None = None) -> DataFrame:
    """docs with n_tokens, ids (array<int>) and decoded (string).

    The ids are those of the tokenizers library for the whole text without
    special tokens added, and the decoded text is that of its decode() with
    special tokens kept.  No row moves: one pass, no shuffle.

    Cases: a null or empty text has no tokens and decodes to the empty text.
    Repeated rows are encoded alike; an empty table gives an empty one.
    Columns of the input with the result's names give way.  Pre-tokens
    longer than 256 characters are encoded without being remembered, and very
    long texts are values within a row.
    """
    docs = without(docs, "n_tokens", "ids", "decoded")
    rows = docs.withColumn("__bpe", encoded(whole_text(text_col), path))
    ids = F.transform(F.filter(F.split(F.col("__bpe.ids").cast("string"), " "), lambda x: x != ""), lambda x: x.cast("int"))
    return rows.select(
        *docs.columns, F.col("__bpe.n_tokens").alias("n_tokens"), ids.alias("ids"), F.col("__bpe.decoded").cast("string").alias("decoded")
    )
