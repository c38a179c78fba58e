"""Figures reported for the measured graphs and programs; fixed values."""

from __future__ import annotations

#: graph, vertices, directed edges, MB, mean degree, largest degree, % of degree >= 32, % of degree >= 512
PROFILES = [
    ("grid", 1048576, 4190208, 37.7, 4.0, 4, 0.0, 0.0),
    ("publication", 540486, 30491458, 124.1, 56.4, 3299, 52.5, 0.092),
    ("rmat", 4194304, 65660814, 542.1, 15.7, 3687, 12.4, 0.045),
    ("community", 4847571, 85702474, 362.2, 17.7, 20333, 14.0, 0.125),
    ("road", 264346, 730100, 6.9, 2.8, 8, 0.0, 0.0),
]
DIAMETERS = {"grid": 2047, "publication": 24, "rmat": 19, "community": 21, "road": 721}
