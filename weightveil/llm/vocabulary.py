"""A public byte-level BPE vocabulary, loaded once in each process, and cuts that no encoding crosses."""

from __future__ import annotations

import base64
from functools import lru_cache

import regex
import tiktoken

#: Any match that holds a letter ends at the next other character, any that holds a digit at the
#: next non-digit, and any that holds another sign at the next blank; so a match starts at each of these places whatever
#: stands further left or right.
CUT = regex.compile(r"(?<=\p{L})(?=\P{L})|(?<=\p{N})(?=\P{N})|(?<=\P{White_Space})(?=\p{White_Space})")
#: Runs of blanks on which the library's own matching runs out of stack, with room to spare.
BLANKS = regex.compile(r"\p{White_Space}{4096,}+")


def default_path() -> str:
    from weightveil import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.tiktoken")


@lru_cache(maxsize=4)
def encoding(path: str) -> tiktoken.Encoding:
    from weightveil import _tokenizer_assets

    with open(path, "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    return tiktoken.Encoding("public", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})


def ids_of(enc: tiktoken.Encoding, text: str) -> list[int]:
    """The text's ids, whatever its length. A long run of blanks is one match, but for its last blank if something follows."""
    out, at = [], 0
    for m in BLANKS.finditer(text) if len(text) >= 4096 else ():
        end = m.end() if m.end() == len(text) else m.end() - 1
        out += enc.encode_ordinary(text[at : m.start()])
        out += enc._encode_single_piece(text[m.start() : end])
        at = end
    return out + enc.encode_ordinary(text[at:]) if at else enc.encode_ordinary(text)


def sure(before: str, after: str) -> bool:
    """Whether a match surely starts between these characters; not all such places, but most that texts have."""
    return before.isalpha() and not after.isalpha() or after == " " and not before.isspace()


def first_cut(text: str, at: int, grow: int = 32) -> int:
    """A first cut at or after `at`, looked for nearby and then in windows that double; len(text) if there is none.
    A cut needs the characters on both of its sides, so 0 is none."""
    n, size = len(text), grow
    at = max(at, 1)
    for k in range(at, min(n, at + grow)):
        if sure(text[k - 1], text[k]):
            return k
    while at < n:
        if m := CUT.search(text, at, min(n, at + size)):
            if m.start() < n:
                return m.start()
        if at + size >= n:
            break
        at, size = at + size, size * 2
    return n


def last_cut(text: str, grow: int = 32) -> int:
    """A last cut inside text, looked for near its end and then in windows that double; 0 if there is none."""
    end, size = len(text), grow
    for k in range(end - 1, max(0, end - grow), -1):
        if sure(text[k - 1], text[k]):
            return k
    while end > 1:
        low, last = max(1, end - size), 0
        for m in CUT.finditer(text, low, min(len(text), end + 1)):
            last = m.start() if m.start() < len(text) else last
        if last:
            return last
        end, size = low, size * 2
    return 0
