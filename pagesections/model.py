"""Schemas of what the stages hand on."""

LINES = (
    "engine string, page_id long, split string, line_no int, type_code int, x int, attrs array<string>, text string, "
    "clean string, c_sig string, skips array<int>, href string"
)
RULES = "engine string, rules string, families string, stops string, n_rules int, n_families int, n_pages int, edges int, cliques int"
RECORDS = (
    "engine string, page_id long, split string, section_no int, label string, origin string, record_no int, lo int, hi int, "
    "title string, href string, snippet string, content string"
)
