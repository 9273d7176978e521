"""Word rules on bytes: the ASCII-folded words of licence scans and decontamination."""

from __future__ import annotations

#: Lower-cases A-Z, keeps a-z, 0-9 and all bytes of non-ASCII characters, and blanks the rest.
FOLD = bytes(b + 32 if 65 <= b <= 90 else b if 48 <= b <= 57 or 97 <= b <= 122 or b >= 128 else 32 for b in range(256))
#: The same bytes are word bytes; used where positions in the text are needed.
WORD_BYTES = rb"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"


def folded_words(text: str | bytes | None) -> list[bytes]:
    """Words of one text; null has none."""
    if text is None:
        return []
    raw = text.encode() if isinstance(text, str) else text
    return raw.translate(FOLD).split()
