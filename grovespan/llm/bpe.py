"""Byte-level BPE by dynamic programming over prefixes, and its decoding.

For each prefix of a piece exactly one token can stand last in the piece's encoding.  The
automaton names all tokens that are suffixes of the prefix; a token fits if the encoding of
what stands before it ends in a token that may stand beside it.  Two tokens may stand side by
side if no merge across their border would come first when both are built up.  The token of
each prefix is stored once, and back-pointers from the end give the ids.

Time is linear in the text, whatever it holds; the caches of pieces and pairs are bounded, and ids
are kept as bytes, four each, as they go into Arrow's arrays.

Defined cases: a null or empty text has no ids and decodes to the empty text; special tokens
in a text become their own ids, as in the tokenizers library; ids that do not form valid
UTF-8 decode with replacement characters; an unknown id raises an error.
"""

from __future__ import annotations

import json
from array import array
from collections.abc import Callable, Iterator
from itertools import accumulate

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import fresh, kept, table, tidy

#: Pieces and pairs remembered by a worker; of twice as many those that were not asked for again are forgotten.
CACHE_PIECES = 100_000
CACHE_PAIRS = 200_000
LONGEST_CACHED = 64
#: Texts, and characters of them, that are encoded and handed on at once (a longer text by itself).
PART_TEXTS = 256
PART_CHARS = 1 << 20
NEVER = 1 << 60


class Recent(dict):
    """What `make` gives for a key.  When `size` keys are new, those become old, and the old that were not asked for since are forgotten.

    Keys that `passes` holds for are not kept.
    """

    def __init__(self, make: Callable, size: int, passes: Callable | None = None):
        self.make, self.size, self.passes, self.old = make, size, passes, {}

    def __missing__(self, key):
        found = self.old.get(key)
        if found is None:
            found = self.make(key)
            if self.passes and self.passes(key):
                return found
        if len(self) >= self.size:
            self.old = dict(self)
            self.clear()
        self[key] = found
        return found


def byte_letters() -> dict[int, str]:
    """The letter that stands for each byte in a byte-level vocabulary: printable Latin-1 itself, others from U+0100 on."""
    own = [b for b in range(256) if 0x21 <= b <= 0x7E or 0xA1 <= b <= 0xAC or 0xAE <= b <= 0xFF]
    rest = [b for b in range(256) if b not in set(own)]
    return {**{b: chr(b) for b in own}, **{b: chr(256 + k) for k, b in enumerate(rest)}}


#: Fixed value: the pattern that the byte-level pre-tokenizer splits by.
PIECES = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"


class ByteBpe:
    """Encoder and decoder of a tokenizers file with a byte-level BPE model."""

    def __init__(self, file: str):
        import ahocorasick
        import regex

        with open(file, encoding="utf-8") as f:
            spec = json.load(f)
        ids: dict[str, int] = spec["model"]["vocab"]
        letters = byte_letters()
        self.latin = str.maketrans({chr(b): c for b, c in letters.items()})
        self.special: dict[str, int] = {t["content"]: t["id"] for t in spec.get("added_tokens", [])}
        self.split_special = regex.compile("(" + "|".join(regex.escape(s) for s in sorted(self.special, key=len, reverse=True)) + ")") if self.special else None
        self.find = regex.compile(PIECES).findall
        #: By token: the rank of the merge that makes it and its halves (-1: none makes it).
        n = max([*ids.values(), *self.special.values()], default=-1) + 1
        self.made, self.left, self.right = (array("i", [-1]) * n for _ in range(3))
        self.rank: dict[int, int] = {}
        for k, merge in enumerate(spec["model"]["merges"]):
            x, y = merge.split(" ") if isinstance(merge, str) else merge
            token = ids[x + y]
            self.rank[ids[x] << 32 | ids[y]] = k
            if self.made[token] < 0:
                self.made[token], self.left[token], self.right[token] = k, ids[x], ids[y]
        self.fits_cache = Recent(self._fits, CACHE_PAIRS)
        self.cache = Recent(self._packed_piece, CACHE_PIECES, lambda piece: len(piece) > LONGEST_CACHED)
        # A token can stand in an encoding only if its own text is encoded as itself: if its halves would not be kept apart.
        single = set(letters.values())
        self.single = {t: i for t, i in ids.items() if len(t) == 1}
        self.lengths = array("i", [0]) * n
        self.automaton = ahocorasick.Automaton(ahocorasick.STORE_INTS)
        for token, i in ids.items():
            if token in single or self.made[i] >= 0 and self._border_is_quiet(self.left[i], self.right[i], self.made[i]):
                self.automaton.add_word(token, i)
                self.lengths[i] = len(token)
        self.automaton.make_automaton()
        back = {ord(c): b for b, c in letters.items()}
        bytes_of: list[bytes | None] = [None] * n
        for t, i in ids.items():
            bytes_of[i] = bytes(back[ord(c)] for c in t) if all(ord(c) in back for c in t) else t.encode()
        for t, i in self.special.items():
            bytes_of[i] = t.encode()
        self.bytes_of = pa.array(bytes_of, type=pa.binary())

    def _edge(self, token: int, halves: array) -> list[tuple[int, int]]:
        """The tokens along one edge of a token's tree, each with the rank at which it goes up into the next (a token itself never does)."""
        edge, made = [(token, NEVER)], self.made
        while (rank := made[token]) >= 0:
            token = halves[token]
            edge.append((token, rank))
        return edge

    def _border_is_quiet(self, x: int, y: int, until: int) -> bool:
        """No merge across the border of x and y comes before rank `until` and before the sides have grown past it."""
        find, right = self.rank.get, self._edge(y, self.left)
        for a, a_ends in self._edge(x, self.right):
            a <<= 32
            for b, b_ends in right:
                r = find(a | b)
                # On a tie the left merge comes first: it takes a away, but b would still be there.
                if r is not None and r < until and r < a_ends and r <= b_ends:
                    return False
        return True

    def _fits(self, pair: int) -> bool:
        return self._border_is_quiet(pair >> 32, pair & 0xFFFFFFFF, NEVER)

    def encode_piece(self, letters: str) -> list[int]:
        """The ids of a piece given in byte letters."""
        n = len(letters)
        if n == 1 and letters in self.single:
            return [self.single[letters]]
        last = [-1] * (n + 1)
        fits, lengths = self.fits_cache, self.lengths
        for end, token in self.automaton.iter(letters):
            at = end + 1
            if last[at] >= 0:
                continue
            start = at - lengths[token]
            if start == 0:
                last[at] = token
            else:
                before = last[start]
                if before >= 0 and fits[before << 32 | token]:
                    last[at] = token
        out = []
        while n:
            token = last[n]
            if token < 0:
                raise ValueError("a byte of the text has no token")
            out.append(token)
            n -= lengths[token]
        out.reverse()
        return out

    def _packed_piece(self, piece: str) -> bytes:
        return array("i", self.encode_piece(piece.encode().decode("latin-1").translate(self.latin))).tobytes()

    def _packed_part(self, part: str) -> bytes:
        return b"".join(map(self.cache.__getitem__, self.find(part)))

    def packed(self, text: str) -> bytes:
        """The ids of a text, four bytes each."""
        if not self.split_special or not any(s in text for s in self.special):
            return self._packed_part(text)
        parts = self.split_special.split(text)
        return b"".join(array("i", [self.special[p]]).tobytes() if k % 2 else self._packed_part(p) for k, p in enumerate(parts))

    def encode(self, text: str) -> list[int]:
        return memoryview(self.packed(text)).cast("i").tolist()

    def encoded(self, texts: list[str]) -> pa.ListArray:
        """The ids of each text."""
        packs = [self.packed(t) for t in texts]
        ends = pa.array([0, *accumulate(len(x) // 4 for x in packs)], type=pa.int32())
        return pa.ListArray.from_arrays(ends, pa.Array.from_buffers(pa.int32(), ends[-1].as_py(), [None, pa.py_buffer(b"".join(packs))]))

    def decoded(self, ids: pa.ListArray) -> pa.Array:
        """The text of each list of ids, of which none is null."""
        tokens = self.bytes_of.take(ids.values)
        if tokens.null_count:
            raise KeyError("an id has no token")
        ends = pa.Array.from_buffers(pa.int32(), len(tokens) + 1, [None, tokens.buffers()[1]], offset=tokens.offset).take(ids.offsets)
        raw = pa.Array.from_buffers(pa.binary(), len(ids), [None, ends.buffers()[1], tokens.buffers()[2]], offset=ends.offset)
        try:
            return raw.cast(pa.string())
        except pa.ArrowInvalid:
            return pa.array([x.decode("utf-8", "replace") for x in raw.to_pylist()], type=pa.string())

    def decode(self, ids: list[int]) -> str:
        return self.decoded(pa.array([ids], type=pa.list_(pa.int32())))[0].as_py()


#: What the coders of a process are kept as; tasks of another kind drop them.
CODERS = "coders"


def coder(file: str) -> ByteBpe:
    coders = kept(CODERS)
    if file not in coders:
        coders[file] = ByteBpe(file)
    return coders[file]


def public_tokenizer(name: str = "byte_bpe_50k.json") -> str:
    """The place of a public vocabulary file, which every machine has installed."""
    from grovespan import _tokenizer_assets

    return _tokenizer_assets.path(name)


def parts_of(texts: pa.Array) -> Iterator[tuple[int, list[str]]]:
    """The texts (null: empty) by parts of PART_TEXTS and about PART_CHARS at most, with the place of the first of each."""
    part, chars, start = [], 0, 0
    for at in range(len(texts)):
        text = texts[at].as_py() or ""
        if part and (len(part) == PART_TEXTS or chars + len(text) > PART_CHARS):
            yield start, part
            part, chars, start = [], 0, at
        part.append(text)
        chars += len(text)
    if part:
        yield start, part


def encode_texts(
    df: DataFrame, file: str, text_col: str = "text", keep: list[str] | None = None, decode: bool = False, compare: bool = False
) -> tuple[DataFrame, str, str]:
    """`keep` (all columns by default), the ids of each text and, if asked for, the text decoded from them or (compare) whether that is the text.

    Returns the frame and the names of the two columns (the second is absent unless decode or compare is set).
    """
    keep = list(df.columns) if keep is None else keep
    ids_col, back_col = fresh(df, "ids"), fresh(df, "same" if compare else "decoded")
    slot = text_col if text_col in keep else fresh(df, "text_in")  # a text that is kept is sent to the worker once
    fields = [T.StructField(ids_col, T.ArrayType(T.IntegerType(), False))] + [T.StructField(back_col, T.BooleanType() if compare else T.StringType())] * (decode or compare)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = coder(file)
        for batch in batches:
            for at, part in parts_of(batch.column(batch.schema.get_field_index(slot))):
                made = [bpe.encoded(part)]
                if decode or compare:
                    back = bpe.decoded(made[0])
                    made.append(pa.array(map(str.__eq__, back.to_pylist(), part), type=pa.bool_()) if compare else back)
                rest = [batch.column(batch.schema.get_field_index(c)).slice(at, len(part)) for c in keep]
                yield pa.RecordBatch.from_arrays(rest + made, names=[*keep, ids_col] + [back_col] * (decode or compare))
            del batch  # else it would be held while the next is read

    sent = keep if slot in keep else [*keep, F.col(text_col).alias(slot)]
    out = df.select(*sent).mapInArrow(tidy(run, CODERS), T.StructType([*[df.schema[c] for c in keep], *fields]))
    return out, ids_col, back_col


def decode_ids(df: DataFrame, file: str, ids_col: str = "ids", keep: list[str] | None = None) -> tuple[DataFrame, str]:
    """`keep` (all columns by default) and the text of each list of ids (null: empty)."""
    keep = list(df.columns) if keep is None else keep
    back_col, slot = fresh(df, "decoded"), fresh(df, "ids_in")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = coder(file)
        for batch in batches:
            ids = pa.array([x or [] for x in batch.column(batch.schema.get_field_index(slot)).to_pylist()], type=pa.list_(pa.int32()))
            yield pa.RecordBatch.from_arrays([batch.column(batch.schema.get_field_index(c)) for c in keep] + [bpe.decoded(ids)], names=[*keep, back_col])

    return df.select(*keep, F.col(ids_col).alias(slot)).mapInArrow(run, T.StructType([*[df.schema[c] for c in keep], T.StructField(back_col, T.StringType())])), back_col


def digests(df: DataFrame, ids: str, decoded: str) -> DataFrame:
    return df.select(
        "doc_id",
        F.size(ids).cast("long").alias("n_tokens"),
        F.sha2(F.concat_ws(",", F.col(ids).cast("array<string>")), 256).alias("ids_sha256"),
        F.sha2(decoded, 256).alias("decoded_sha256"),
    )


def op1_bpe_round_trip(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return digests(*encode_texts(docs, public_tokenizer(), keep=["doc_id"], decode=True))
