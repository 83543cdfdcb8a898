"""What differs between language pairs, and the printed cut-offs; all of it is data."""

from __future__ import annotations

from dataclasses import dataclass, field

LATIN = "abcdefghijklmnopqrstuvwxyz"


@dataclass(frozen=True)
class PairSpec:
    """Scripts, digits and language codes of a pair; ``ranges`` are regex character ranges without brackets."""

    name: str
    foreign: str  # expected script of the foreign side
    english: str = r"\x{0000}-\x{00FF}"
    native_digits: str = ""
    letters: str = ""  # images of a-z in the derived corpora
    src_lang: str = "en"
    tgt_lang: str = "xx"
    extra_allowed: str = ""


def _run(first: int, n: int) -> str:
    return "".join(chr(first + i) for i in range(n))


PAIRS = {
    "A": PairSpec("A", r"\x{0900}-\x{097F}", native_digits=_run(0x966, 10), letters=_run(0x915, 26), tgt_lang="xa"),
    "B": PairSpec("B", r"\x{0400}-\x{04FF}", letters=_run(0x430, 26), tgt_lang="xb"),
}

#: The ten used features in the order of the cut-off table, and how each passes: below or above its cut-off, strictly.
FEATURES = ["align_cost", "lm_src_h", "lm_tgt_h", "lid1_src", "lid1_tgt", "char_en", "char_fg", "term_punct", "numeral_sim", "corpus_ok"]
BELOW = {"align_cost", "lm_src_h", "lm_tgt_h"}
#: The further potential features.
POTENTIAL = ["lm_avg", "lm_max", "lm_absdiff", "lid2_src", "lid2_tgt"]


@dataclass(frozen=True)
class CutoffPreset:
    name: str
    cutoffs: dict[str, float | None] = field(default_factory=dict)

    def active(self) -> dict[str, float]:
        return {f: c for f, c in self.cutoffs.items() if c is not None}


def _preset(name: str, *values: float | None) -> CutoffPreset:
    return CutoffPreset(name, dict(zip(FEATURES, values, strict=True)))


# Printed cut-offs (None: blank). seed_A moves the blank of seed_A_literal to the target language model.
PRESETS = {
    p.name: p
    for p in [
        _preset("seed_A_literal", 1, 5, 0, None, 0, 0, 0, -2, 0.5, 0),
        _preset("seed_A", 1, 5, None, 0, 0, 0, 0, -2, 0.5, 0),
        _preset("crawl_A", 4, 10, 9, 0, 0, 0, 0, -2, 0.5, 0),
        _preset("bic_A", None, None, None, 0, 0, 0, 0, -2, 0.5, 0),
        _preset("seed_B", 2, 6, 5, 0, 0, 0, 0, -1.5, 0.5, 0),
        _preset("crawl_B", 3, 10, 10, 0, 0, 0, 0, -1, 0.5, 0),
        _preset("bic_B", None, 10, 10, 0, 0, 0, 0, -2, 0.5, 0),
    ]
}
