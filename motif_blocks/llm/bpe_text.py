"""Pre-token splitting and byte-level BPE ids for vocabulary files of public tokenizers.

The split equals the library's byte-level pre-tokenizer; ids of one pre-token come from the rank
file of the same vocabulary, because a pre-token's ids depend on nothing around it.
"""

from __future__ import annotations

import base64
import json
import re
from functools import lru_cache

import regex

# fixed values: white space of the byte-level pre-tokenizer, and its alternatives
WHITE = "\\t-\\r \\x85\\xa0\\u1680\\u2000-\\u200a\\u2028\\u2029\\u202f\\u205f\\u3000"
ENDINGS = "'s|'t|'re|'ve|'m|'ll|'d"


def _pattern(letters: str, numbers: str, white: str) -> str:
    return rf"{ENDINGS}| ?[{letters}]+| ?[{numbers}]+| ?[^{white}{letters}{numbers}]+|[{white}]+(?![^{white}])|[{white}]+"


_full = regex.compile(_pattern(r"\p{L}", r"\p{N}", WHITE))
# Latin-1 texts need no property tables; the classes are those of the characters up to U+00FF
_latin = re.compile(_pattern("A-Za-z\xaa\xb5\xba\xc0-\xd6\xd8-\xf6\xf8-\xff", "0-9\xb2\xb3\xb9\xbc-\xbe", "\\t-\\r \\x85\\xa0"))


def pre_tokens(text: str) -> list[str]:
    try:
        text.encode("latin-1")
    except UnicodeEncodeError:
        return _full.findall(text)
    return _latin.findall(text)


@lru_cache(maxsize=4)
def encoder(vocab_json: str):
    """A function from one pre-token to its ids, and the special strings with their ids."""
    import tiktoken

    with open(vocab_json, encoding="utf-8") as f:
        spec = json.load(f)
    special = {t["content"]: t["id"] for t in spec["added_tokens"]}
    with open(vocab_json.removesuffix(".json") + ".tiktoken", "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in (line.split() for line in f if line.strip())}
    own = tiktoken.Encoding("own", pat_str=r"(?s:.+)", mergeable_ranks=ranks, special_tokens={})
    return own.encode_ordinary, special


def splitter(special: dict[str, int]):
    return re.compile("(" + "|".join(map(re.escape, sorted(special, key=len, reverse=True))) + ")") if special else None
