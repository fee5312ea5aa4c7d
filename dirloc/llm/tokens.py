"""Token ids of whole texts by the tokenizers library, at the cost of each different word of a batch once.

The tokenizer drops white space and no token spans it, so the ids of a text are those of its words in a row. A word of
plain letters with or without closing punctuation is two parts, its letters in lower case and what closes it; every
other word is one. Different words are parted by built-in functions of Arrow; parts are kept with their ids, those that
come again longest. New parts go to the library's model directly, many in a call, if they are plain, and through its
whole pipeline otherwise. Tests hold this against encoding whole texts.
"""

from __future__ import annotations

import codecs
import re

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from tokenizers import Tokenizer
from tokenizers.pre_tokenizers import ByteLevel

#: Parts kept by a task, of those that came again and of those that did not; parts looked up at a time.
CACHE, STEP = 150_000, 50_000
VOCABULARY = "word_bpe_49k.json"
#: Words of letters that are one code point in composed form, and what may close them; the parts of such words.
_PLAIN = "^(?P<letters>[A-Za-zÀ-ÖØ-öø-ÿ]+)(?P<closing>[.,;:!?|%&*$#]*)$"
_PART = re.compile("[a-zß-öø-ÿ]+|[.,;:!?|%&*$#]+")

_loaded: dict[str, Encoder] = {}


def path(vocabulary: str = VOCABULARY) -> str:
    from dirloc import _tokenizer_assets

    return _tokenizer_assets.path(vocabulary)


def encoder(file: str) -> Encoder:
    """This process's encoder of a vocabulary file."""
    if file not in _loaded:
        _loaded[file] = Encoder(file)
    return _loaded[file]


class Encoder:
    def __init__(self, file: str):
        self.tokenizer = Tokenizer.from_file(file)
        self.bare = Tokenizer(self.tokenizer.model)
        self.kind = np.dtype("<u2" if self.tokenizer.get_vocab_size() <= 1 << 16 else "<u4")
        #: Ids of parts that came in two steps, and of those that came in one.
        self.known: dict[str, bytes] = {}
        self.fresh: dict[str, bytes] = {}
        #: By byte, the library's stand-ins for the bytes of the letters above.
        level, table = ByteLevel(add_prefix_space=False, use_regex=False), list(map(chr, range(256)))
        for c in filter(str.isalpha, map(chr, range(0xC0, 0x100))):
            for byte, sign in zip(c.encode(), level.pre_tokenize_str(c)[0][0], strict=True):
                table[byte] = sign
        self.signs = "".join(table)

    def _learn(self, new: list[str]) -> dict[str, bytes]:
        out, plain = {}, []
        for p in new:
            if _PART.fullmatch(p):
                plain.append(p)
            else:
                out[p] = np.array(self.tokenizer.encode(p, add_special_tokens=False).ids, self.kind).tobytes()
        if plain:
            signs = codecs.charmap_decode("\n".join(plain).encode(), "strict", self.signs)[0].split("\n")
            got = self.bare.encode(signs, is_pretokenized=True, add_special_tokens=False)
            ends = self.kind.itemsize * np.searchsorted(np.array(got.word_ids, np.int64), np.arange(len(plain)), "right")
            data, start = np.array(got.ids, self.kind).tobytes(), 0
            for p, end in zip(plain, ends.tolist(), strict=True):
                out[p], start = data[start:end], end
        return out

    def _of(self, parts: list[str]) -> list[bytes]:
        known, fresh = self.known, self.fresh
        out = list(map(known.get, parts))
        left = [i for i, x in enumerate(out) if x is None]
        new = []
        for i in left:
            p = parts[i]
            if (ids := fresh.pop(p, None)) is None:
                new.append(p)
            else:
                known[p] = out[i] = ids
        if new:
            got = self._learn(new)
            fresh |= got
            for i in left:
                if out[i] is None:
                    out[i] = got[parts[i]]
        if len(fresh) > CACHE:
            fresh.clear()
        if len(known) > CACHE:
            self.known, self.fresh = {}, known
        return out

    def batch(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """The ids of texts, end to end, as numbers of `kind`, and where each text's end; a null text has none."""
        words = pc.ascii_split_whitespace(pc.fill_null(texts.cast(pa.string()), ""))  # at just the six separators
        coded = words.flatten().dictionary_encode()
        split = pc.extract_regex(coded.dictionary, _PLAIN)
        first = pc.coalesce(pc.utf8_lower(pc.struct_field(split, "letters")), coded.dictionary).dictionary_encode()
        second = pc.fill_null(pc.struct_field(split, "closing"), "").dictionary_encode()
        found, sizes = [], [np.zeros(0, np.int64)]
        for parts in (first.dictionary, second.dictionary):
            for at in range(0, len(parts), STEP):
                ids = self._of(parts.slice(at, STEP).to_numpy(zero_copy_only=False).tolist())
                found.append(b"".join(ids))
                sizes.append(np.fromiter(map(len, ids), np.int64, len(ids)))
        size = np.concatenate(sizes) // self.kind.itemsize
        code = coded.indices.to_numpy()
        # each word is two parts, of which either may have no ids
        unit = np.column_stack([first.indices.to_numpy()[code], second.indices.to_numpy()[code] + len(first.dictionary)]).ravel()
        start, n = (np.cumsum(size) - size)[unit], size[unit]
        ends = np.concatenate([np.zeros(1, np.int64), np.cumsum(n)])
        at = np.repeat(start - ends[:-1], n)
        at += np.arange(len(at))
        return np.frombuffer(b"".join(found), self.kind)[at], ends[2 * words.offsets.to_numpy()[1:]]

    def each(self, texts: pa.Array, end: int) -> list[np.ndarray]:
        """The ids of each text with `end` behind them."""
        ids, ends = self.batch(texts)
        last = np.array([end], self.kind)
        return [np.concatenate([ids[a:b], last]) for a, b in zip([0, *ends.tolist()], ends.tolist(), strict=False)]

    def ids(self, text: bytes) -> bytes:
        """The ids of a text, as little-endian numbers of `kind`."""
        return self.batch(pa.array([text.decode()]))[0].tobytes()
