import numpy as np

WORDS = [f"{a}{b}{c}" for a in ("the", "on", "er", "ha", "re", "ti", "an") for b in ("n", "th", "st", "le") for c in ("ing", "ed", "ou", "es", "ly")]


def prose(rng: np.random.Generator, n: int) -> str:
    return " ".join(rng.choice(WORDS, n)) + "."


DOC = "doc_id long, text string, lang string, source string, n_chars long"
ODD = [(None, "a text without an id", "en", "src1", 20), (90, None, None, None, None), (91, "", "en", "src2", 0), (92, "  \n\t ", "en", "", 5), (93, "%%% ###", "de", "odd source", 7)]
