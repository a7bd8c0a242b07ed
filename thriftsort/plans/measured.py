"""Trials that were measured here, by ``bench.py --trials``: 600,000 lines of 100 bytes, 24 runs."""

# Threads, phase, repetition, seconds.
TRIALS = [
    (1, "formation", 1, 4.384),
    (1, "merge", 1, 2.877),
    (1, "formation", 2, 4.618),
    (1, "merge", 2, 2.744),
    (1, "formation", 3, 3.949),
    (1, "merge", 3, 2.487),
    (1, "formation", 4, 3.509),
    (1, "merge", 4, 1.955),
    (1, "formation", 5, 3.083),
    (1, "merge", 5, 1.929),
    (2, "formation", 1, 1.965),
    (2, "merge", 1, 1.649),
    (2, "formation", 2, 1.878),
    (2, "merge", 2, 1.572),
    (2, "formation", 3, 2.094),
    (2, "merge", 3, 1.933),
    (2, "formation", 4, 2.282),
    (2, "merge", 4, 1.939),
    (2, "formation", 5, 2.131),
    (2, "merge", 5, 1.769),
    (3, "formation", 1, 2.247),
    (3, "merge", 1, 2.356),
    (3, "formation", 2, 2.355),
    (3, "merge", 2, 2.347),
    (3, "formation", 3, 2.275),
    (3, "merge", 3, 2.141),
    (3, "formation", 4, 2.481),
    (3, "merge", 4, 2.511),
    (3, "formation", 5, 2.803),
    (3, "merge", 5, 2.118),
    (4, "formation", 1, 1.63),
    (4, "merge", 1, 1.514),
    (4, "formation", 2, 1.466),
    (4, "merge", 2, 1.396),
    (4, "formation", 3, 1.673),
    (4, "merge", 3, 1.697),
    (4, "formation", 4, 1.482),
    (4, "merge", 4, 1.506),
    (4, "formation", 5, 1.463),
    (4, "merge", 5, 1.464),
]
TRIAL_COLUMNS = "threads long, phase string, rep long, seconds double"
