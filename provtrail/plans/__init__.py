"""Trail expressions: syntax, automaton, and plans on either store."""
