"""Property maps: which classes a symbol carries."""

from __future__ import annotations

#: Nine classes of letters.
LETTER_CLASSES = {
    "vowel": "aeiouàáâäèéêëìíîïòóôöùúûü",
    "consonant": "bcdfghjklmnpqrstvwxyzçñß",
    "front": "eièéêëìíîïäöü",
    "back": "ouòóôùúû",
    "accented": "àáâäèéêëìíîïòóôöùúûüçñ",
    "liquid": "lr",
    "nasal": "mnñ",
    "plosive": "pbtdkgcq",
    "fricative": "fvszhxçß",
}
#: The nine properties of residues.
RESIDUE_CLASSES = {
    "V": ["small", "aliphatic", "hydrophobic"],
}


def of_letters(classes: dict[str, str] = LETTER_CLASSES, only: tuple[str, ...] | None = None) -> dict[str, list[str]]:
    """letter -> its classes."""
    out: dict[str, list[str]] = {}
    for name, letters in classes.items():
        if only is None or name in only:
            for x in letters:
                out.setdefault(x, []).append(name)
    return out
