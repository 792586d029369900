"""Pre-tokens of byte-level BPE vocabularies, and worker-side caches of what each pre-token encodes to.

The pattern that splits text before the merges is that of the public rank files.
A text is cut into pre-tokens here only if all its characters lie in blocks that
the library and the `regex` package classify alike (tests compare every code
point of them); any other text goes through the library whole.
"""

from __future__ import annotations

import base64
import json
import os
from collections.abc import Callable, Iterator

os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")

import numpy as np  # noqa: E402
from malleon import _tokenizer_assets  # noqa: E402
import regex  # noqa: E402

from malleon.llm.runtime import once  # noqa: E402, F401

PATTERN = regex.compile(_tokenizer_assets.PATTERN)
#: Characters outside the blocks that both classifications agree on.
UNSAFE = regex.compile("[^\u0000-՗ՠ-֊֐-࡯ऀ-௿Ḁ-⁯₠-⯿　-꒏가-힣豈-￿\U0001f300-\U0001f9ff]")
#: A piece always ends between a character and white space after it.
_CUT = regex.compile(r"\S(?=\s)")
SEGMENT = 1 << 17
CACHE_CAP = 400_000
LONGEST_CACHED = 64


def segments(text: str) -> Iterator[str]:
    """Parts of a long text, cut where a pre-token surely ends, so that lists of pre-tokens stay short."""
    at = 0
    while len(text) - at > SEGMENT and (cut := _CUT.search(text, at + SEGMENT)):
        yield text[at : cut.end()]
        at = cut.end()
    yield text[at:] if at else text


class PieceCache(dict):
    """piece -> value; seeded with a broadcast table of frequent pieces, filled on misses, and cut back to the seed when full."""

    def __init__(self, make: Callable[[str], object], seed: dict | None = None, cap: int = CACHE_CAP):
        super().__init__(seed or {})
        self.make, self.seed, self.cap = make, seed or {}, cap + len(seed or {})

    def __missing__(self, piece: str):
        value = self.make(piece)
        if len(piece) <= LONGEST_CACHED:
            if len(self) >= self.cap:
                self.clear()
                self.update(self.seed)
            self[piece] = value
        return value


class LibraryTokenizer:
    """A tokenizer file of the `tokenizers` library. Without post-processing, padding and truncation."""

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.path = path
        self.library = Tokenizer.from_file(path)
        self.library.no_padding()
        self.library.no_truncation()
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        split, added = spec.get("pre_tokenizer") or {}, spec.get("added_tokens") or []
        #: Whether texts may be cut into pre-tokens that encode apart.
        self.by_piece = (
            split.get("type") == "ByteLevel" and split.get("use_regex", True) and not split.get("add_prefix_space")
            and spec.get("normalizer") is None and (spec.get("model") or {}).get("type") == "BPE" and not (spec["model"].get("dropout"))
        )
        self.added = regex.compile("|".join(regex.escape(t["content"]) for t in added)) if added else None

        self.ranks = self._by_rank(spec["model"]) if self.by_piece else None

    @staticmethod
    def _by_rank(model: dict):
        """The same vocabulary for the rank library, if each merge makes an id that no later merge undercuts: then least rank and first merge are one rule."""
        import tiktoken

        plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
        shown = {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(b for b in range(256) if b not in plain)}
        vocab = model["vocab"]
        made = [vocab["".join(m.split(" ") if isinstance(m, str) else m)] for m in model["merges"]]
        if model.get("ignore_merges") or made != sorted(set(made)) or len(made) + 256 > len(vocab):
            return None
        ranks = {bytes(shown[c] for c in word): i for word, i in vocab.items() if all(c in shown for c in word)}
        known = set(made)
        ranks = {w: i for w, i in ranks.items() if len(w) == 1 or i in known}
        return tiktoken.Encoding("vocabulary", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})

    def whole(self, text: str) -> list[int]:
        return self.library.encode(text, add_special_tokens=False).ids

    def ids(self, text: str) -> np.ndarray:
        """The ids as the library gives them; by ranks where those must agree."""
        if self.ranks is not None and self.splits(text):
            return self.ranks.encode_to_numpy(text, disallowed_special=())
        return np.array(self.whole(text), "<u4")

    def splits(self, text: str) -> bool:
        """Whether the text is the concatenation of pre-tokens that this module finds."""
        return self.by_piece and not UNSAFE.search(text) and not (self.added and self.added.search(text))


class RankTokenizer:
    """A rank file of the `tiktoken` library, split by the public pattern, without special tokens."""

    def __init__(self, path: str):
        import tiktoken

        self.path = path
        with open(path, "rb") as f:
            ranks = {base64.b64decode(word): int(rank) for word, rank in map(bytes.split, f)}
        self.library = tiktoken.Encoding("ranks", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
        self.bytes_of = [b""] * (max(ranks.values()) + 1)
        for word, rank in ranks.items():
            self.bytes_of[rank] = word

    def whole(self, text: str) -> list[int]:
        return self.library.encode_ordinary(text)

    def decode(self, ids) -> bytes:
        return b"".join(map(self.bytes_of.__getitem__, ids))
