"""Column expressions: text, urls, html, ids."""
