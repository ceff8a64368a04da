"""Fixed schemas of the engine, as DDL strings."""

POINTS = "series_id long, idx long, re double, im double"
ROWS = "series_id long, row long, re array<double>, im array<double>"
TILES = "series_id long, tile_row long, tile_col long, rows int, cols int, re array<double>, im array<double>"
BLOCKS = "series_id long, block long, re array<double>, im array<double>"
ROOTS = "j long, k long, re double, im double"
CYCLES = "cycle_id long, step int, src long, dst long"
DIGIT_STAGES = "stage int, space string, perm array<int>"
TRACE = "pass int, op string, seq long, block long"
