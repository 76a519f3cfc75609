"""Schemas of the data model."""

from __future__ import annotations

ELEMENTS = "elem_id long, root_id long, path long, level int, verts array<long>, is_leaf boolean"
VERTICES_2D = "vid long, x long, y long"
GV = "vtx long, w long"
GE = "src long, dst long, w long"
PART = "vtx long, p int"
PROJECTION = "fine long, coarse long"
MOVES = "root_id long, p_from int, p_to int, w long"
DELTA_V = "vtx long, w_old long, w_new long"
DELTA_E = "src long, dst long, w_old long, w_new long"
H = "p int, q int, w long"
