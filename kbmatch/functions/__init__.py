"""Column expressions: tokens, values, stems, scores."""
