"""Fixed schemas of the mesh tables, as DDL. Infinity is the positive infinity of double."""
SURFACE_POINT = "node_id long, gx int, gy int, x double, y double, z double, sx long, sy long, sz long, n long, imputed boolean"
MESH_EDGE = "a long, b long"
MESH_FACE = "a long, b long, c long"
#: What a builder emits for each node; labels, intervals and links are derived from it. The place is the mean
#: of the rows below, sums over n, unless (ox, oy, oz) names another.
TREE_NODE = "node_id long, sx long, sy long, sz long, n long, leaf_count long, raw_err double, left_id long, right_id long, wing_left long, wing_right long, min_leaf long, step long, ox double, oy double, oz double"
MESH_LINK = "a long, b long, lo double, hi double"
BOX = "qid int, strip int, x0 double, x1 double, y0 double, y1 double, e0 double, e1 double"

#: Inner nodes made by the greedy builders get this plus the leaf id that the merge retires.
INNER = 1 << 42
#: Schedule trees: level and row of a cell within its id.
LEVEL, ROW = 1 << 40, 1 << 20
