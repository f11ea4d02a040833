"""Defaults of the methods and workloads, in one place."""

from __future__ import annotations

from dataclasses import dataclass, field

DALTON = 1_000_000  # all masses are whole micro-daltons

#: Monoisotopic residue masses in micro-daltons (fixed values).
RESIDUE_MASS = {
    "G": 57021464, "A": 71037114, "S": 87032028, "P": 97052764, "V": 99068414, "T": 101047679, "C": 103009185, "L": 113084064, "I": 113084064, "N": 114042927,
    "D": 115026943, "Q": 128058578, "K": 128094963, "E": 129042593, "M": 131040485, "H": 137058912, "F": 147068414, "R": 156101111, "Y": 163063329, "W": 186079313,
}
WATER, PROTON = 18010565, 1007276
#: Variable modifications: residue and mass shift in micro-daltons (fixed values).
MODIFICATIONS = {"N": 984016, "Q": 984016, "K": 114042927, "C": 114042927, "M": 15994915}
MODIFICATION_SETS = {"none": "", "M": "M", "M+NQ": "MNQ", "all": "NQKCM"}


@dataclass(frozen=True)
class Settings:
    """Settings of digestion, grouping, index and search."""

    missed: int = 0
    length: tuple[int, int] = (6, 40)
    mass_ud: tuple[int, int] = (100 * DALTON, 5000 * DALTON)
    max_group_size: int = 20
    d_abs: int = 2
    d_norm_percent: int = 86
    resolution_ud: int = 10_000
    tolerance_ud: int = 50_000
    precursor_tolerance_ud: int | None = None
    min_shared: int = 4
    max_peaks: int = 100
    modifications: dict[str, int] = field(default_factory=dict)
    max_modified: int = 5
    parts: int = 16


PAPER_SETTINGS = Settings(missed=2, modifications=dict(MODIFICATIONS))
