"""Token ids of a public byte-level BPE vocabulary.

The vocabulary file of the tokenizers library is the authority; where the same vocabulary is at
hand as ranks, tiktoken encodes from those, which gives the same ids several times faster. Texts
that hold a special token's string go through the tokenizers library itself, whose treatment of
them counts. At a worker's start both are compared on a probe text.
"""

from __future__ import annotations

import base64
import os
from collections.abc import Callable

PROBE = "It's 1234 tokens, été  Übermut\n\n\t x!!   \U0001f600 they'll  "


class Encoder:
    """Callable: texts -> lists of ids. path: a tokenizers JSON file; ranks: the same vocabulary for tiktoken, or None."""

    def __init__(self, path: str, ranks: str | None, pattern: str | None) -> None:
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.exact = Tokenizer.from_file(path)
        self.special = [t.content for t in self.exact.get_added_tokens_decoder().values()]
        self.fast: Callable[[str], list[int]] | None = None
        if ranks and os.path.exists(ranks):
            import tiktoken

            with open(ranks, "rb") as lines:
                table = {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}
            fast = tiktoken.Encoding("ranks", pat_str=pattern, mergeable_ranks=table, special_tokens={}).encode_ordinary
            if fast(PROBE) == self.by_library(PROBE):
                self.fast = fast

    def by_library(self, text: str) -> list[int]:
        return self.exact.encode(text, add_special_tokens=False).ids

    def __call__(self, text: str | None) -> list[int]:
        if not text:
            return []
        if self.fast is None or any(s in text for s in self.special):
            return self.by_library(text)
        return self.fast(text)


def default_files() -> tuple[str, str | None, str | None]:
    """Paths of the 50k byte-level vocabulary, as tokenizers file and as ranks, and its pattern."""
    from rowmeet import _tokenizer_assets as public

    return public.path("byte_bpe_50k.json"), public.path("byte_bpe_50k.tiktoken"), public.PATTERN
