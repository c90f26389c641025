"""Fixed schemas and constants of the map engine."""

from __future__ import annotations

NODES = "net string, node_id bigint, x bigint, y bigint, is_station boolean"
EDGES = "net string, edge_id bigint, u bigint, v bigint, lines array<string>"
GNODES = "net string, gx int, gy int"
GEDGES = "net string, ax int, ay int, bx int, by int, dir int, span int"

#: Eight directions of an octilinear grid, against the clock from east; six of a triangular one in axial steps.
OCTI = ((1, 0), (1, 1), (0, 1), (-1, 1), (-1, 0), (-1, -1), (0, -1), (1, -1))
HEXA = ((1, 0), (0, 1), (-1, 1), (-1, 0), (0, -1), (1, -1))
#: Greatest node degree that a layout can draw.
LAYOUT_DEGREE = {"octi": 8, "hexa": 6, "ortho": 4}
#: Bend costs by the number of steps between the two directions of travel: none is straight on.
#: Octilinear angles 180, 135, 90, 45; hexalinear 180, 120, 60; orthoradial 180, 90. Our own defaults.
BEND_COSTS = {"octi": (0.0, 1.0, 1.5, 2.0), "hexa": (0.0, 1.0, 2.0), "ortho": (0.0, 1.0)}
#: Families of networks: one each of the first two, one for each district of ids of the others.
NETS = ("hub_net", "nation_net", "supplier_net", "user_net", "vector_net")
#: Cells within which grid points are candidates for a node.
RADIUS = 2.5
