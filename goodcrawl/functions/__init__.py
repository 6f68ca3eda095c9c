"""Column expressions: text, URLs, HTML, formulas."""
