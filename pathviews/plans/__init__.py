"""Driver-side planning: syntax, automata, plan graph, estimates, view selection."""
