"""Fixed schemas of the engine's tables."""

POINTS = "id long, features array<double>"
EDGES = "u long, v long, w double"
BLOCK_EDGES = "block int, u long, v long, w double"
DENDROGRAM = "step long, left long, right long, height double, size long"
CLUSTERS = "id long, cluster long"
