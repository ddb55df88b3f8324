"""Driver-side plans: patterns, trails, candidates, selection and rewriting over element sets."""
