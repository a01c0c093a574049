"""Exact token ids of the tokenizers library at several times its speed on repetitive text.

Texts are cut where the pre-tokenizer always cuts (before a single space between two
non-space characters and around a line break between two of them; for the lower-casing
vocabulary at any white space), each distinct piece is encoded by the library once and kept
in a bounded cache, and a text's ids are the concatenation of its pieces' ids. A text in
which the cut could matter is encoded whole.
"""

from __future__ import annotations

import re
from itertools import repeat
from unicodedata import normalize

import numpy as np

from .common import kept_while_used

CACHE_PIECES = 300_000
LARGE_CACHE = 1_000_000  # some 200 MB in a Python worker
ENCODED_AT_ONCE = 500
SLICE = 4_000_000  # bytes of text encoded at once
SMALL_SLICE, LARGE_SLICE = 2_000_000, 8_000_000  # where memory is short, and where it is not
STOPS = ".,;:!?"
BARE = "\x1f"  # begins a piece that no space precedes; a text that holds it is encoded whole
NEW = object()
ODD_BREAKS = re.compile(r"[\x1c-\x1f]")
ODD_ENDS = "\x85" + chr(0x200B) + chr(0xFEFF) + chr(0x180E)


class Encoder:
    """Encoder(path).ids(texts) -> little-endian unsigned 32-bit ids of each text, as bytes.

    Pieces of the byte-level vocabulary stand for themselves after a space, those that begin with BARE for the rest of
    them; pieces of the lower-casing vocabulary are words.
    """

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.tool = Tokenizer.from_file(path)
        self.tool.encode_special_tokens = False
        self.tool.no_padding()
        self.tool.no_truncation()
        self.lower = '"type":"Lowercase"' in self.tool.to_str().replace(" ", "")
        self.mark = "" if self.lower else BARE
        self.most = CACHE_PIECES
        self.cache: dict[str, bytes | None] = {}
        if hasattr(self.tool.model, "_resize_cache"):
            self.tool.model._resize_cache(0)  # each piece comes once, so the library's own cache would only cost
        size = self.tool.get_vocab_size()
        names = [self.tool.id_to_token(i) or "" for i in range(size)]
        # a piece's first id begins with the byte-level space sign, or its last one with the end-of-word sign
        self.line = self.tool.token_to_id("Ċ")
        self.edge = np.array([x.endswith("</w>") if self.lower else x.startswith("Ġ") for x in names])

    def encoded(self, some: list[str]) -> list[np.ndarray]:
        return [np.array(e.ids, "<u4") for e in self.tool.encode_batch_fast(some, add_special_tokens=False)]

    def whole(self, text: str) -> bytes:
        return self.encoded([text])[0].tobytes()

    def text_of(self, piece: str) -> str:
        if self.lower:
            return piece
        return piece[1:] if piece[:1] == BARE else " " + piece

    def safe(self, piece: str) -> bool:
        """Whether cuts at both ends of the piece are cuts of the pre-tokenizer too."""
        if self.lower or piece == BARE + "\n":
            return True
        bare = piece[1:] if piece[:1] == BARE else piece
        return bool(bare) and bare == bare.strip() and bare[0] not in ODD_ENDS and bare[-1] not in ODD_ENDS

    def joined(self, some: list[str], glue: str, split_at, mark: str = "") -> None:
        """Encode words in a few texts; split_at(ids) finds the bounds of their ids, one more than words, and what to leave out.

        mark: what their pieces begin with, beside the word.
        """
        lead = glue if glue == " " and not self.lower else ""
        for k in range(0, len(some), 8 * ENCODED_AT_ONCE):
            parts = [some[i : i + ENCODED_AT_ONCE] for i in range(k, min(k + 8 * ENCODED_AT_ONCE, len(some)), ENCODED_AT_ONCE)]
            for part, ids in zip(parts, self.encoded([lead + glue.join(p) for p in parts])):
                at, skip = split_at(ids)
                if mark:
                    part = [mark + x for x in part]
                if len(at) != len(part) + 1 or at[0] != 0 or at[-1] - skip != len(ids):
                    self.cache.update((x, self.whole(self.text_of(x))) for x in part)
                    continue
                raw, ends = ids.tobytes(), (at * 4).tolist()
                self.cache.update(zip(part, [raw[i : j - 4 * skip] for i, j in zip(ends, ends[1:])]))

    def learn(self, new) -> None:
        """Put an Arrow array of pieces that are not in the cache there; None for a piece at which a cut could matter.

        A word that punctuation ends is put together from the word and its end, so each word is encoded once.
        """
        import pyarrow as pa
        import pyarrow.compute as pc

        cache, mark = self.cache, self.mark
        listed = lambda x: x.to_numpy(zero_copy_only=False).tolist()
        bare = pc.starts_with(new, mark) if mark else pa.array(np.zeros(len(new), bool))
        body = pc.if_else(bare, pc.utf8_slice_codeunits(new, 1), new) if mark else new
        stem = pc.utf8_rtrim(body, STOPS)
        word = pc.utf8_is_alpha(stem)
        if self.lower:  # a last letter that changes with its case or with what follows
            late = pc.and_(word, pc.match_substring_regex(stem, "[\u0130-\U0010ffff]$"))
            wrong = [k for k in np.flatnonzero(np.array(late)).tolist() if not normalize("NFC", stem[k].as_py()[-1].lower())[-1].isalpha()]
            if wrong:
                keep = np.array(word)
                keep[wrong] = False
                word = pa.array(keep)
        plain = [x for x in listed(pc.unique(stem.filter(pc.and_not(word, bare)))) if x not in cache]
        if self.lower:
            self.joined(plain, " ", lambda ids: (np.r_[0, np.flatnonzero(self.edge[ids]) + 1], 0))
        else:
            self.joined(plain, " ", lambda ids: (np.r_[np.flatnonzero(self.edge[ids]), len(ids)], 0))
            first = [x for x in listed(pc.unique(stem.filter(pc.and_(word, bare)))) if mark + x not in cache]
            self.joined(first, "\n", lambda ids: (np.r_[0, np.flatnonzero(ids == self.line) + 1, len(ids) + 1], 1), mark)
        odd = listed(new.filter(pc.invert(word)))
        ends = pc.and_(word, pc.less(pc.binary_length(stem), pc.binary_length(body)))
        pieces, stems = listed(new.filter(ends)), listed(stem.filter(ends))
        # an end stands alone, without a space before it; stems keep their piece's mark
        cuts = [len(x) + (len(p) > 0 and bool(mark) and p[0] == mark) for p, x in zip(pieces, stems)]
        stops = [mark + p[k:] for p, k in zip(pieces, cuts)]
        rest = [x for x in odd if self.safe(x)]
        rest += set(stops).difference(cache, rest)
        cache.update(zip(odd, [None] * len(odd)))
        for k in range(0, len(rest), 1000):
            part = rest[k : k + 1000]
            cache.update((x, ids.tobytes()) for x, ids in zip(part, self.encoded([self.text_of(x) for x in part])))
        cache.update((p, cache[p[:k]] + cache[stop]) for p, k, stop in zip(pieces, cuts, stops))

    def cut(self, texts):
        """(lists of pieces, whether a cut could matter) of an Arrow array of texts; both as Arrow arrays."""
        import pyarrow as pa
        import pyarrow.compute as pc

        if self.lower:
            return pc.utf8_split_whitespace(texts), pc.match_substring_regex(texts, ODD_BREAKS.pattern)
        odd = pc.match_substring(texts, BARE)
        lines = pc.match_substring(texts, "\n")
        if pc.any(lines).as_py():
            for near in ("\n\n", " \n", "\n "):
                lines = pc.and_not(lines, pc.match_substring(texts, near))
            lines = pc.and_not(lines, pc.or_(pc.starts_with(texts, "\n"), pc.ends_with(texts, "\n")))
            texts = pc.if_else(lines, pc.replace_substring(texts, "\n", f" {BARE}\n {BARE}"), texts)
        return pc.split_pattern(pc.binary_join_element_wise(pa.scalar(BARE, texts.type), texts, pa.scalar("", texts.type)), " "), odd

    def flat(self, texts) -> tuple[np.ndarray, np.ndarray]:
        """(ids of an Arrow array of texts one after another, where each text's begin and the last one's end); nulls have none.

        Pieces are told apart by Arrow, so each distinct one of the array is looked up once; the rest is array work.
        """
        import pyarrow as pa

        kept_while_used(drop_encoders)
        texts = texts.cast(pa.large_string()).fill_null("")
        lists, odd = self.cut(texts)
        coded = lists.values.dictionary_encode()
        some = coded.dictionary.to_numpy(zero_copy_only=False).tolist()
        if len(self.cache) > self.most:
            # what these texts use again is what is frequent
            old, self.cache = self.cache, {}
            self.cache.update((x, old[x]) for x in some if x in old)
        raws = list(map(self.cache.get, some, repeat(NEW)))
        if new := [k for k, x in enumerate(raws) if x is NEW]:
            self.learn(coded.dictionary.take(pa.array(new)))
            for k in new:
                raws[k] = self.cache[some[k]]
        at, place = lists.offsets.to_numpy().astype(np.int64), coded.indices.to_numpy()
        whole = np.array(odd, bool)
        if None in raws:
            bad = np.cumsum(np.r_[False, np.array([x is None for x in raws])[place]])
            whole |= bad[at[1:]] > bad[at[:-1]]
            raws = [x or b"" for x in raws]
        size = np.fromiter(map(len, raws), np.int64, len(raws)) // 4
        first, own = np.cumsum(size) - size, size[place]
        ends = np.r_[0, np.cumsum(own)]
        kind = np.int32 if max(ends[-1], size.sum()) < 2**31 else np.int64
        ids = np.frombuffer(b"".join(raws), "<u4")[np.repeat((first[place] - ends[:-1]).astype(kind), own) + np.arange(ends[-1], dtype=kind)]
        ends = ends[at]
        return self.with_whole(texts, whole, ids, ends) if whole.any() else (ids, ends)

    def with_whole(self, texts, whole: np.ndarray, ids: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """ids and ends with the ids of some texts replaced by those of the uncut texts."""
        parts, size, done = [], np.diff(ends), 0
        for k in np.flatnonzero(whole):
            own = self.encoded([texts[int(k)].as_py()])[0]
            parts += [ids[ends[done] : ends[k]], own]
            size[k], done = len(own), k + 1
        return np.concatenate([*parts, ids[ends[done] :]]), np.r_[0, np.cumsum(size)]

    def ended(self, texts, end_id: int) -> tuple[np.ndarray, np.ndarray]:
        """As flat, with an end id after each text."""
        ids, ends = self.flat(texts)
        n = len(ends) - 1
        out = np.full(len(ids) + n, end_id, "<u4")
        out[np.arange(len(ids)) + np.repeat(np.arange(n), np.diff(ends))] = ids
        return out, ends + np.arange(n + 1)

    def ids(self, texts: list[str | None]) -> list[bytes]:
        import pyarrow as pa

        flat, ends = self.flat(pa.array(texts, pa.large_string()))
        raw, at = flat.astype("<u4").tobytes(), (4 * ends).tolist()
        return [raw[i:j] for i, j in zip(at, at[1:])]


_kept: dict[str, Encoder] = {}


def drop_encoders() -> None:
    _kept.clear()


def encoder(path: str, most: int = CACHE_PIECES) -> Encoder:
    """One encoder for each file and Python worker, which keeps about so many pieces, and goes when no task has asked for it for some seconds."""
    import os

    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    kept_while_used(drop_encoders)
    one = _kept.get(path)
    if one is None:
        one = _kept[path] = Encoder(path)
    one.most = most
    return one


def slices(batch, most: int = SLICE, rows: int = 8192):
    """(ids, texts) arrays of runs of an Arrow batch of at most so many bytes of text each; one row at least."""
    import pyarrow.compute as pc

    ends = np.cumsum(pc.binary_length(batch.column(1)).fill_null(0).to_numpy())
    i = 0
    while i < len(ends):
        j = int(np.searchsorted(ends, (ends[i - 1] if i else 0) + most, side="right"))
        j = max(i + 1, min(j, i + rows))
        yield batch.column(0).slice(i, j - i), batch.column(1).slice(i, j - i)
        i = j


def vocabulary(name: str) -> str:
    """Place of a public tokenizer's file; the files stay outside the repository."""
    from spotlight import _tokenizer_assets

    return str(_tokenizer_assets.path(name))
