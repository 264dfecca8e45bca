"""Methods on contexts, concepts, key sets, rules and diagrams."""
