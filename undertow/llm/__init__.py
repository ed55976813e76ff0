"""Operators for preparing training text: fingerprints, near-duplicate search, token counts, archives,
classifiers, packing, mixing and line de-duplication. Nothing outside this subpackage imports it."""
