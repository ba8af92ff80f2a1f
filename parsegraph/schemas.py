"""Output schemas. Positions are characters, counted from 1."""

BITS = "block_id long, n_chars long, n_bits long, n_elements long, labels_read long"
EDGES = "block_id long, src int, dst int, dist int, len int"
REACH = "block_id long, reach array<array<int>>"
VERTICES = "block_id long, v int, reach int, lo int, hi int, alive boolean"
PARSE = "block_id long, seq int, src int, dst int, kind string, chr string, dist int, len int, bits int"
COMPRESSED = "block_id long, code string, method string, n_chars long, n_bits long, n_elements long, payload binary"
STATS = "block_id long, n_vertices long, n_vertices_kept long, n_edges long, n_edges_kept long, n_edges_ever long, candidate_tests long, predecessor_scans long"
CUTS = "block_id long, v int"
EXPLICIT = "block_id long, method string, n_bits long, n_elements long"
EVER = "block_id long, src int, dst int, bits int, kept boolean"
