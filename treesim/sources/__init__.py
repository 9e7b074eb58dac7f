"""Where trees come from: relational tables, markup, JSON, brackets, and a generator."""
