"""Alphabets, projections of given texts onto them, and the codes of signatures."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F

LATIN = "abcdefghijklmnopqrstuvwxyz"


@dataclass(frozen=True)
class Alphabet:
    name: str
    letters: str
    #: image of each Latin letter
    image: str

    def code(self, ch: str) -> int:
        return self.letters.find(ch)

    def codes(self, s: str) -> tuple[int, ...]:
        return tuple(map(self.code, s))

    def hashes(self, bits: int = 2) -> list[int]:
        """Signature code of each letter, 1 ... 2 ** bits - 1; 0 is kept for uncertain characters."""
        real = (1 << bits) - 1
        if real < 2:
            raise ValueError("at least two bits are needed for two codes")
        return [1 + i % real for i in range(len(self.letters))]


def _cyclic(letters: str, start: int) -> str:
    return "".join(letters[(start + i) % len(letters)] for i in range(26))


_PROTEIN = "ACDEFGHIKLMNPQRSTVWY"
ALPHABETS = {a.name: a for a in (Alphabet("dna4", "ACGT", _cyclic("ACGT", 97 % 4)), Alphabet("prot20", _PROTEIN, _cyclic(_PROTEIN, 0)), Alphabet("lower26", LATIN, LATIN), Alphabet("event5", "CEPSV", ""), Alphabet("status3", "FOP", ""))}


def project(text: Column, alphabet: Alphabet) -> Column:
    """Letters A-Z and a-z only, lower-cased, each replaced by its image."""
    plain = F.lower(F.regexp_replace(text, "[^A-Za-z]", ""))
    return plain if alphabet.image == LATIN else F.translate(plain, LATIN, alphabet.image)


def project_sql(text: str, alphabet: Alphabet) -> str:
    plain = f"lower(regexp_replace({text}, '[^A-Za-z]', '', 'g'))"
    return plain if alphabet.image == LATIN else f"translate({plain}, '{LATIN}', '{alphabet.image}')"
