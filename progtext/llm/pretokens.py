"""Cutting text into the pre-tokens of the byte-level tokenizer, exactly as its library does.

The cut is made with the published byte-level pattern by a fast regex engine. That engine may know a newer
Unicode version than the library, so a text with characters outside scripts on which both agree is cut by the
library's own pre-tokenizer. ``<|endoftext|>`` inside a text is one added token, as the library treats it.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from itertools import islice

from progtext import _tokenizer_assets
import regex

SPECIAL = "<|endoftext|>"
PIECES = regex.compile(_tokenizer_assets.PATTERN)
#: Characters on which the two Unicode versions agree; checked code point by code point in tests.
UNSURE = re.compile("[^\x00-\u0557\u2000-\u208e\u20a0-\u20bf\u3000-\u9fef\uac00-\ud7a3]")
#: Long texts are cut in runs of so many pre-tokens, so that no list of a whole long text is held.
LONG, RUN = 1 << 22, 1 << 17


def tokenizer_path(name_or_path: str) -> str:
    return name_or_path if "/" in name_or_path else _tokenizer_assets.path(name_or_path)


def runs(text: str, library) -> Iterator[list[str]]:
    """Lists of consecutive pre-tokens of a text without special strings."""
    if UNSURE.search(text):
        yield [text[a:b] for _, (a, b) in library.pre_tokenizer.pre_tokenize_str(text)]
    elif len(text) < LONG:
        yield PIECES.findall(text)
    else:
        found = (m.group() for m in PIECES.finditer(text))
        while part := list(islice(found, RUN)):
            yield part
