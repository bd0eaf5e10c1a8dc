"""From sheets to plans: intermediate form, checks, analyses, lowering."""
