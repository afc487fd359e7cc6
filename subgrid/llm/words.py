"""Words as runs of ASCII letters, digits and non-ASCII bytes, in lower case."""

from __future__ import annotations

#: Lower-cases A-Z and turns every other ASCII byte that is no letter or digit into a space.
TO_WORDS = bytes(b + 32 if 65 <= b <= 90 else b if 48 <= b <= 57 or 97 <= b <= 122 or b >= 128 else 32 for b in range(256))


def words(text: str | None) -> list[bytes]:
    """Words of the whole text, as UTF-8 in lower case; null has none."""
    return (text or "").encode().translate(TO_WORDS).split()
