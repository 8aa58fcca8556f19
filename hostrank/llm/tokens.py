"""Token ids of whole texts by a public tokenizer file, quickly.

Both vocabularies cut a text before every run of white space that follows a visible character, whatever stands left of it,
so the ids of a text are the ids of its segments (white space, then visible characters) one after another. Words recur;
each Python worker keeps the ids of the segments seen last, in two generations of bounded size, and asks the tokenizer for
the others, a batch at a time.
"""

from __future__ import annotations

import os
import re
from array import array
from collections.abc import Iterable

import numpy as np

#: White space as Unicode has it; Python's own class also holds U+001C to U+001F.
SPACE = r"\t-\r \x85\xa0\u1680\u2000-\u200a\u2028\u2029\u202f\u205f\u3000"
SEGMENT = re.compile(f"[{SPACE}]*[^{SPACE}]+|[{SPACE}]+")
GENERATION = 500_000
LONGEST_KEPT = 40

_coders: dict[tuple[str, bool], "SegmentCoder | ByteCoder"] = {}


class SegmentCoder:
    def __init__(self, path: str):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.young: dict[str, bytes] = {}
        self.old: dict[str, bytes] = {}

    def pieces(self, text: str) -> list[str]:
        return SEGMENT.findall(text)

    def asked(self, segments: list[str]) -> Iterable[tuple[str, bytes]]:
        """Segments with their ids, from the tokenizer."""
        for at in range(0, len(segments), 20_000):
            part = segments[at : at + 20_000]
            for s, e in zip(part, self.tokenizer.encode_batch_fast(part, add_special_tokens=False), strict=True):
                yield s, np.array(e.ids, "<u4").tobytes()

    def encode(self, texts: Iterable[str]) -> list[bytes]:
        """Each text's ids as little-endian unsigned 32-bit integers."""
        cut = [self.pieces(t) for t in texts]
        new = set().union(*cut).difference(self.young)
        found = {s: self.old[s] for s in new if s in self.old} if self.old else {}
        missing = [s for s in new if s not in found]
        found.update(self.asked(missing))
        long = {s: b for s, b in found.items() if len(s) > LONGEST_KEPT}
        self.young.update(found if not long else ((s, b) for s, b in found.items() if len(s) <= LONGEST_KEPT))
        ids = self.young if not long else self.young | long
        out = [b"".join(map(ids.__getitem__, one)) for one in cut]
        if len(self.young) > GENERATION:
            self.old, self.young = self.young, {}
        return out


#: The word vocabulary's pattern of parts.
PARTS = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"
#: The same for printable Latin-1: white space 0, letters 1, digits 2, others 3; any other character (4) is left to the tokenizer.
KINDS = np.full(256, 4, "u1")
for _kind, _chars in (
    (3, [*range(0x21, 0x7F), *range(0xA1, 0xAD), 0xAE, 0xAF, *range(0xB0, 0xC0), 0xD7, 0xF7]), (0, [0x09, 0x0A, 0x0D, 0x20]), (2, [*range(0x30, 0x3A), 0xB2, 0xB3, 0xB9, 0xBC, 0xBD, 0xBE]),
    (1, [*range(0x41, 0x5B), *range(0x61, 0x7B), 0xAA, 0xB5, 0xBA, *range(0xC0, 0xD7), *range(0xD8, 0xF7), *range(0xF8, 0x100)]),
):
    KINDS[_chars] = _kind
TAKEN = bytes(np.flatnonzero(KINDS < 4).astype("u1"))
LOWER = np.array([ord(chr(c).lower()) if len(chr(c).lower()) == 1 and ord(chr(c).lower()) < 256 else c for c in range(256)], "u1")
#: What ends a part, and what ends a text: neither stands in a text of the characters above.
END_PART, END_TEXT = 1, 2


class WordCoder(SegmentCoder):
    """For a vocabulary that lower-cases, drops white space and marks the ends of parts.

    Texts of printable Latin-1 are lower-cased and cut into parts here, all texts of a batch as one array, and merged by a quicker
    library whose ranks are read from the tokenizer file: a byte that no such text holds ends each part, and its union
    with a byte before it comes before all other merges, as it stands in the file. All other texts go through the tokenizer.
    """

    def __init__(self, path: str, spec: dict):
        super().__init__(path)
        import tiktoken

        byte = {c: b for b, c in enumerate(byte_alphabet())}
        special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        suffix, ranks = spec["model"]["end_of_word_suffix"], {}
        for token, i in spec["model"]["vocab"].items():
            if token not in special:
                body = token.removesuffix(suffix)
                ranks[bytes(byte[c] for c in body) + (bytes([END_PART]) if body != token else b"")] = i
        self.end = ranks[bytes([END_TEXT])]
        self.encoding = tiktoken.Encoding("word-level", pat_str="[^\x01\x02]+\x01|\x02", mergeable_ranks=ranks, special_tokens=special)

    def encode(self, texts: Iterable[str]) -> list[bytes]:
        texts, plain = list(texts), []
        out: list[bytes] = [b""] * len(texts)
        slow = []
        for i, t in enumerate(texts):
            try:
                raw = t.encode("latin-1")
            except UnicodeEncodeError:
                slow.append(i)
                continue
            if raw.translate(None, TAKEN) or b"<|" in raw:
                slow.append(i)
            else:
                plain.append((i, raw))
        if plain:
            try:
                ids = self.merged(b"\x02".join(raw for _, raw in plain) + b"\x02")
            except BaseException as e:  # the library may panic where memory or a part's length is beyond it
                if isinstance(e, (KeyboardInterrupt, SystemExit, MemoryError)):
                    raise
                slow += [i for i, _ in plain]
            else:
                stop = np.flatnonzero(ids == self.end)
                for (i, _), a, b in zip(plain, np.concatenate([[0], stop[:-1] + 1]).tolist(), stop.tolist(), strict=True):
                    out[i] = ids[a:b].tobytes()
        for i, ids in zip(slow, super().encode([texts[i] for i in slow]), strict=True):
            out[i] = ids
        return out

    def merged(self, raw: bytes) -> np.ndarray:
        """Ids of texts that END_TEXT ends, each followed by the id of END_TEXT."""
        low = LOWER[np.frombuffer(raw, "u1")]
        kind = KINDS[low]
        last = np.empty(len(low), bool)
        last[:-1] = kind[1:] != kind[:-1]
        last[-1] = True
        last |= kind == 2
        quote = np.flatnonzero(low[:-1] == 39)
        if len(quote):  # 's and its like are parts of their own where nothing of their kind stands before
            quote = quote[(quote == 0) | (kind[quote - 1] != 3)]
            one, two = low[quote + 1], low[np.minimum(quote + 2, len(low) - 1)]
            short = np.isin(one, np.frombuffer(b"stmd", "u1"))
            long = ((one == 114) | (one == 118)) & (two == 101) | (one == 108) & (two == 108)
            last[quote[short | long]] = False
            last[quote[short] + 1] = True
            last[quote[long] + 1], last[quote[long] + 2] = False, True
        solid = kind != 0
        last &= solid & (kind != 4)
        n = solid.view("u1") + last.view("u1")
        stop = np.cumsum(n, dtype="i8")
        out = np.full(int(stop[-1]), END_PART, "u1")
        out[(stop - n)[solid]] = low[solid]
        return self.encoding.encode_to_numpy(out.tobytes().decode("latin-1"), allowed_special=set(), disallowed_special=())


class ByteCoder:
    """The same ids for a byte-level vocabulary, through a quicker library whose ranks are read from the tokenizer file.

    Texts that it can't take (and files of another kind) go through the tokenizer itself.
    """

    def __init__(self, path: str, spec: dict):
        import tiktoken
        from hostrank._tokenizer_assets import PATTERN

        special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        byte = {c: b for b, c in enumerate(byte_alphabet())}
        ranks = {bytes(byte[c] for c in token): i for token, i in spec["model"]["vocab"].items() if token not in special}
        self.encoding = tiktoken.Encoding("byte-level", pat_str=PATTERN, mergeable_ranks=ranks, special_tokens=special)
        self.special, self.path = set(special), path

    def encode(self, texts: Iterable[str]) -> list[bytes]:
        out = []
        for text in texts:
            try:
                out.append(self.encoding.encode_to_numpy(text, allowed_special=self.special, disallowed_special=()).astype("<u4").tobytes())
            except BaseException as e:  # the library panics on some very long runs of one kind of character
                if isinstance(e, (KeyboardInterrupt, SystemExit, MemoryError)):
                    raise
                out += coder(self.path, plain=True).encode([text])
        return out


def byte_alphabet() -> list[str]:
    """The printable character that stands for each byte in byte-level vocabularies: itself, or from U+0100 on in order."""
    shown = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    rest = iter(range(0x100, 0x200))
    return [chr(b) if b in shown else chr(next(rest)) for b in range(256)]


def coder(path: str, plain: bool = False) -> SegmentCoder | ByteCoder:
    """The worker's coder for a tokenizer file, made once; ``plain``: the one that fits any file."""
    if (path, plain) not in _coders:
        import json

        spec = json.load(open(path, encoding="utf-8"))
        steps = [n["type"] for n in (spec.get("normalizer") or {}).get("normalizers", [])]
        first = ((spec.get("pre_tokenizer") or {}).get("pretokenizers") or [{}])[0]
        if plain:
            _coders[path, plain] = SegmentCoder(path)
        elif steps == ["NFC", "Replace", "Lowercase"] and (first.get("behavior"), first.get("invert"), first.get("pattern")) == ("Removed", True, {"Regex": PARTS}):
            _coders[path, plain] = WordCoder(path, spec)
        elif (spec.get("pre_tokenizer") or {}).get("type") == "ByteLevel" and not spec.get("normalizer"):
            _coders[path, plain] = ByteCoder(path, spec)
        else:
            _coders[path, plain] = SegmentCoder(path)
    return _coders[path, plain]
