"""From queries to DataFrame plans."""
