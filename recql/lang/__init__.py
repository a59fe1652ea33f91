"""The rule language: syntax tree, parser, analysis."""
