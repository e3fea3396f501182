"""Where data comes from: tables, text, planted data, corpora; and versioned tables that a chain writes."""
