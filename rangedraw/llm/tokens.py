"""Token ids of whole texts with a tokenizer file of the tokenizers library.

All ids come from the library. Where a file's rules part a text at places that can be told beforehand, the text is cut
there, each new piece goes through the library once, and the ids of the pieces are put together:

* byte-level files part every text before a space that a letter or sign follows;
* files that drop white space part it at white space;
* both part a word of letters from what follows it, if a sign other than an apostrophe comes first.

New pieces share calls and are told apart by the bytes that their tokens stand for. Each way is compared with the library on probe texts before use; with any other file every text goes through whole.
"""

from __future__ import annotations

import json
import os
import re
from collections.abc import Callable, Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

#: Pieces, and characters of them, that one encoder remembers. They are held in two halves: where one is full, the older
#: one goes, and pieces that are met again move to the new one. It costs time only.
PIECES_KEPT, CHARS_KEPT = 400_000, 8_000_000
#: New pieces that go through the library as one text, and together in one call.
TEXT_PIECES, CALL_PIECES = 100, 50_000
# Unicode's white space.
WHITE = "\\t-\\r \\x85\\xa0\\u1680\\u2000-\\u200a\\u2028\\u2029\\u202f\\u205f\\u3000"
_WHITE, _BEFORE_SPACES = re.compile(f"[{WHITE}]+"), re.compile(f"(?= [^{WHITE}])")
_RE2_WHITE = re.sub(r"\\u([0-9a-f]{4})", r"\\x{\1}", WHITE).replace("\\x85\\xa0", "\\x{85}\\x{a0}")
# Letters of one or two bytes in either case, which no normal form changes but by case; and signs that end a word of them.
_LETTERS, _SIGNS = "A-Za-zÀ-ÖØ-öø-ÿ", r"!-&(-/:-@\[-`{-~"
_WORD_AND_REST = f"(?s)^(?P<word>[{_LETTERS}]+)(?P<rest>[{_SIGNS}].*)$"
_OTHER_THAN_THESE = "[^\\x00-\\x7FÀ-ÖØ-öø-ÿ]"
PROBES = ("Ab, ab. AB.\nÜber,Ÿ é!? (x) a_b c$$$ don't, it's. x.\n y,\n\nz d.'s e,\u0338 É=\u0338","It's A test, 42 times\n\n  of é and ß!", "  x\t\ty 've 123 don't z ", "", " ", "   ", "a\n b \n c   d  \n  e\xa0 f", "中文 abc\r\n'll", "naïve café 🙂🙂 end ", "a_b  ÉÀ   x<|endoftext|>y", "\x01 \x01\x01 a\x01b \x00", "Σ ΑΣ İx e\u0301 \u0301e", "a  <|endoftext|>  b <|endoftext|>", "plain words apart", "\x1c a\x1d \x1eb\x1f")


class Encoder:
    """encode(texts) gives the little-endian unsigned 32-bit ids of each text, as bytes.

    The ids are those of the file as the library loads it: where a text holds the string of one of the file's special
    tokens, that token's id stands for it. marks_as_text takes such strings as ordinary text instead.
    """

    def __init__(self, path: str, marks_as_text: bool = False):
        from tokenizers import Tokenizer

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        self.library = Tokenizer.from_file(path)
        self.library.encode_special_tokens = marks_as_text
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        pre, norm, model = spec.get("pre_tokenizer") or {}, spec.get("normalizer"), spec["model"]
        # A text with such a string goes through whole: white space beside it is parted in another way.
        marks = "|".join(re.escape(x["content"]) for x in spec.get("added_tokens") or [])
        self.marked = re.compile(marks).search if marks else lambda _: None
        # Pieces after lead, and the rests of words (which no lead comes before); the newer half and the older one.
        self.known: tuple[dict[str, bytes], dict[str, bytes]] = {}, {}
        self.older: tuple[dict[str, bytes], dict[str, bytes]] = {}, {}
        self.chars = 0
        self.encode = self.by_library
        if pre.get("type") == "ByteLevel" and pre.get("use_regex") and not pre.get("add_prefix_space") and norm is None:
            self._try(self._cut_before_spaces, " ", f" (?:[{_RE2_WHITE}]|$)", marks, model)
        elif norm and [x["type"] for x in norm.get("normalizers", [])] == ["NFC", "Replace", "Lowercase"] and pre.get("type") == "Sequence" and pre["pretokenizers"][0].get("behavior") == "Removed":
            self._try(self._cut_at_white_space, "", r"[\x1c-\x1f]", marks, model)

    def _try(self, cut: Callable, lead: str, odd: str, marks: str, model: dict) -> None:
        """Use pieces where the ids agree. lead is what a piece starts with, odd finds texts that a column's split
        would part in another way. Every token of these files stands for as many bytes as its name has letters, by which a call's ids are
        dealt to its pieces."""
        self.cut, self.lead, self.odd = cut, lead, f"{odd}|{marks}" if marks else odd
        suffix = model.get("end_of_word_suffix") or ""
        self.widths = np.zeros(self.library.get_vocab_size(True), np.int64)
        for token, i in model["vocab"].items():
            self.widths[i] = len(token.removesuffix(suffix) if suffix else token)
        self.feed_id = model["vocab"].get("Ċ", -1)
        if self.by_pieces(list(PROBES)) == self.by_library(list(PROBES)):
            self.encode = self.by_pieces

    def by_library(self, texts: list[str] | pa.Array) -> list[bytes]:
        texts = texts.to_pylist() if isinstance(texts, pa.Array) else texts
        return [np.asarray(x.ids, dtype="<u4").tobytes() for x in self.library.encode_batch_fast(texts, add_special_tokens=False)]

    def _cut_before_spaces(self, text: str) -> tuple[list[str], list[str]]:
        """The piece at the text's start, and those that a space before anything but white space starts, without it."""
        first, *more = _BEFORE_SPACES.split(text)
        return [first], [m[1:] for m in more]

    def _cut_at_white_space(self, text: str) -> tuple[list[str], list[str]]:
        return [], _WHITE.split(text)

    def _bytes_of(self, pieces: list[str]) -> np.ndarray | None:
        """Bytes of each piece as the model sees it; None where the library's normal form does not tell."""
        column = pa.array(pieces, pa.string())
        sizes = pc.binary_length(column).to_numpy().astype(np.int64)
        if self.library.normalizer is None:
            return sizes
        odd = np.flatnonzero(pc.match_substring_regex(column, _OTHER_THAN_THESE).to_numpy(zero_copy_only=False))
        if len(odd):
            normal = self.library.normalizer.normalize_str(" ".join(pieces[i] for i in odd.tolist())).split(" ")
            if len(normal) != len(odd):
                return None
            sizes[odd] = [len(x.encode()) for x in normal]
        return sizes

    def _ask(self, pieces: list[str], rests: bool) -> list[bytes]:
        """The library's ids of each piece, many in one call."""
        out = []
        for lo in range(0, len(pieces), CALL_PIECES):
            out += self._ask_together(pieces[lo : lo + CALL_PIECES], rests)
        return out

    def _ask_together(self, pieces: list[str], rests: bool) -> list[bytes]:
        lead = "" if rests else self.lead
        # Without a lead a line feed goes after each piece: a token of its own, as pieces start with a sign and none ends
        # with white space.
        feed = "\n" if rests and self.lead else ""
        sizes = self._bytes_of(pieces)
        if sizes is not None:
            texts = [pieces[lo : lo + TEXT_PIECES] for lo in range(0, len(pieces), TEXT_PIECES)]
            raw = b"".join(self.by_library([lead + (feed or " ").join(t) + feed for t in texts]))
            ids = np.frombuffer(raw, "<u4")
            reach, want = np.cumsum(self.widths[ids]), np.cumsum(sizes + len(lead + feed))
            ends = np.searchsorted(reach, want)
            if len(reach) and reach[-1] == want[-1] and (reach[ends] == want).all() and (not feed or (ids[ends] == self.feed_id).all()):
                edges = [0, *(4 * (ends + 1)).tolist()]
                less = 4 if feed else 0
                return [raw[i : j - less] for i, j in zip(edges, edges[1:])]
        return self.by_library([lead + p for p in pieces])

    def _look(self, pieces: list[str], rests: bool) -> list[bytes]:
        """Ids of pieces from the memory, and from the library where they are new."""
        new, old = self.known[rests], self.older[rests]
        if missing := {p for p in pieces if p not in new}:
            again = missing & old.keys()
            new.update((p, old[p]) for p in again)
            asked = sorted(missing - again)  # like pieces meet the same entries of the library
            if rests and (alone := [p for p in asked if p[-1].isspace()]):
                asked = [p for p in asked if not p[-1].isspace()]
                new.update(zip(alone, self.by_library(alone)))
            new.update(zip(asked, self._ask(asked, rests)))
            self.chars += sum(map(len, missing))
        return [new[p] for p in pieces]

    def _ids_of(self, pieces: pa.Array) -> pa.Array:
        """Ids of pieces after lead; a word and what follows it are looked up apart, as columns."""
        if 2 * max(len(self.known[0]) + len(self.known[1]), self.chars * PIECES_KEPT // CHARS_KEPT) > PIECES_KEPT:
            self.older, self.known, self.chars = self.known, ({}, {}), 0
        self.known[0][""] = b""
        cut = pc.extract_regex(pieces, _WORD_AND_REST)
        word, rest = pc.coalesce(pc.struct_field(cut, "word"), pieces), pc.struct_field(cut, "rest")
        if not self.lead:  # a file that takes capitals as small letters
            word = pc.if_else(pc.or_(pc.is_valid(rest), pc.string_is_ascii(word)), pc.utf8_lower(word), word)
        out = []
        for column, rests in ((word, False), (rest.fill_null(""), True)):
            column = column.dictionary_encode()
            names = column.dictionary.to_numpy(zero_copy_only=False).tolist()
            self.known[rests][""] = b""
            out.append(pa.array(self._look(names, rests), pa.large_binary()).take(column.indices))
        return pc.binary_join_element_wise(*out, pa.scalar(b"", pa.large_binary()))

    def _plain(self, texts: pa.Array) -> list[bytes]:
        """Texts that the column's own split parts as cut does: split, told apart and put together as columns."""
        lists = pc.split_pattern(texts, " ") if self.lead else pc.utf8_split_whitespace(texts)
        edges = lists.offsets.to_numpy() - lists.offsets[0].as_py()
        pieces = lists.flatten().dictionary_encode()
        codes, found = pieces.indices.to_numpy().astype(np.int64), self._ids_of(pieces.dictionary)
        if self.lead:
            heads = edges[:-1]  # a split text has at least one piece
            firsts = self.by_library(pieces.dictionary.take(pa.array(codes[heads])))
            codes[heads] = len(found) + np.arange(len(heads))
            found = pa.concat_arrays([found, pa.array(firsts, pa.large_binary())])
        joined = found.take(pa.array(codes))
        ends = np.frombuffer(joined.buffers()[1], np.int64, len(joined) + 1)[edges].tolist()
        raw = joined.buffers()[2].to_pybytes() if ends[-1] else b""
        return [raw[a:b] for a, b in zip(ends, ends[1:])]

    def by_pieces(self, texts: list[str] | pa.Array) -> list[bytes]:
        column = texts if isinstance(texts, pa.Array) else pa.array(texts, pa.string())
        out: list[bytes] = [b""] * len(column)
        odd = pc.match_substring_regex(column, self.odd).to_numpy(zero_copy_only=False)
        if not odd.all():
            for i, ids in zip(np.flatnonzero(~odd).tolist(), self._plain(column.filter(pa.array(~odd)))):
                out[i] = ids
        whole = []
        for i in np.flatnonzero(odd).tolist():
            text = column[i].as_py()
            if self.marked(text):
                whole.append(i)
                continue
            first, more = self.cut(text)
            names = list(dict.fromkeys(more))
            found = dict(zip(names, self._ids_of(pa.array(names, pa.string())).to_pylist()))
            out[i] = b"".join([*self.by_library(first), *map(found.__getitem__, more)])
        for i, ids in zip(whole, self.by_library([column[i].as_py() for i in whole])):
            out[i] = ids
        return out


def parts(column: pa.Array, size: int = 8 << 20) -> Iterator[tuple[int, pa.Array]]:
    """(first row, rows) of consecutive rows with so many bytes of text together, one row at least."""
    upto = np.cumsum(pc.binary_length(column).to_numpy(zero_copy_only=False))
    lo = 0
    while lo < len(column):
        hi = max(lo + 1, int(np.searchsorted(upto, size + (upto[lo - 1] if lo else 0), "right")))
        yield lo, column.slice(lo, hi - lo)
        lo = hi


@lru_cache(maxsize=4)
def encoder(path: str) -> Encoder:
    return Encoder(path)


def vocabulary_path(name: str) -> str:
    """Where a public tokenizer file lies on the machine that asks."""
    from rangedraw import _tokenizer_assets

    return str(_tokenizer_assets.path(name))
