"""Token ids of a rank vocabulary, with a memo of space-delimited chunks."""

from __future__ import annotations

import base64
import functools
import json
import re

import numpy as np

#: White space that is neither a blank nor a line feed, by any of the regex engines involved.
_ODD_SPACE = re.compile("[\\t\\x0b-\\r\\x1c-\\x1f\\x85\\xa0\\u1680\\u180e\\u2000-\\u200d\\u2028\\u2029\\u202f\\u205f\\u3000\\ufeff]")


def read_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as lines:
        return {base64.b64decode(token): int(rank) for token, rank in map(bytes.split, lines)}


def added_tokens(json_path: str) -> tuple[tuple[str, int], ...]:
    """Text and id of the tokens that the .json form adds to its ranks and recognises in a text as it stands."""
    with open(json_path, encoding="utf-8") as file:
        added = json.load(file)["added_tokens"]
    if odd := [t["content"] for t in added if t["single_word"] or t["lstrip"] or t["rstrip"] or t["normalized"]]:
        raise ValueError(f"added tokens that don't stand for themselves only: {odd}")
    return tuple((t["content"], t["id"]) for t in added)


class ChunkMemo(dict):
    """Remembers what `encode` gives; emptied when it holds `bound` entries."""

    def __init__(self, encode, bound: int):
        super().__init__()
        self.encode, self.bound = encode, bound


class ChunkEncoder:
    """Encodes texts chunk by chunk. A chunk starts at a blank, where the pre-token pattern always
    breaks if the blank doesn't follow other white space; texts where it does, and texts that hold one of
    the `added` tokens, which `encode_added` recognises, are encoded whole.
    The chunks of a batch that aren't remembered are encoded in one call: as each starts at a blank,
    their ids follow one another, and the tokens' byte lengths tell where each chunk's ids end."""

    def __init__(self, encode, token_bytes, bound: int = 250_000, longest: int = 200, added=(), encode_added=None):
        self.added, self.encode_added = tuple(added), encode_added
        self.encode, self.bound, self.longest = encode, bound, longest
        self.width, self.memo = np.array(token_bytes, np.int64), {}

    def batch(self, texts: list[str]) -> list[bytes]:
        """ids of each text as little-endian uint32 bytes."""
        split: list[list[str] | None] = []
        for text in texts:
            odd = "  " in text or "\n " in text or text[-1:] in " \n" or _ODD_SPACE.search(text) or self._holds_added(text)
            tail = None if odd else text.split(" ")
            split.append(None if odd or max(map(len, tail)) > self.longest else tail)
        missing = set()
        for tail in split:
            if tail:
                missing.update(tail[1:])
        missing = list(missing.difference(self.memo))
        if len(self.memo) + len(missing) > self.bound:
            self.memo.clear()
            missing = list({c for tail in split if tail for c in tail[1:]})
        whole = [c for c in missing if c and c[-1] != "\n"]
        if whole:
            ids = np.asarray(self.encode(" " + " ".join(whole)), "<u4")
            ends = np.cumsum([len(c.encode()) + 1 for c in whole])
            cut = (4 * (np.searchsorted(np.cumsum(self.width[ids]), ends) + 1)).tolist()
            raw = ids.tobytes()
            self.memo.update(zip(whole, [raw[a:b] for a, b in zip([0, *cut], cut)]))
        for c in missing:
            if c not in self.memo:
                self.memo[c] = self._ids(" " + c)
        get = self.memo.__getitem__
        return [self._ids(t) if s is None else self._ids(s[0]) + b"".join(map(get, s[1:])) for t, s in zip(texts, split)]

    def _holds_added(self, text: str) -> bool:
        return any(t in text for t in self.added)

    def _ids(self, text: str) -> bytes:
        encode = self.encode_added if self._holds_added(text) else self.encode
        return np.asarray(encode(text), "<u4").tobytes() if text else b""


@functools.lru_cache(maxsize=2)
def library_encoder(ranks_path: str, pattern: str) -> ChunkEncoder:
    """The rank vocabulary through its own library, with the added tokens of the .json form beside the
    rank file; the same ids as that form gives."""
    import tiktoken

    ranks, added = read_ranks(ranks_path), dict(added_tokens(f"{ranks_path.removesuffix('.tiktoken')}.json"))
    encoding = tiktoken.Encoding("ranks", pat_str=pattern, mergeable_ranks=ranks, special_tokens=added)
    widths = [len(t) for t, _ in sorted(ranks.items(), key=lambda x: x[1])]
    return ChunkEncoder(encoding.encode_ordinary, widths, added=added, encode_added=functools.partial(encoding.encode, allowed_special="all"))
