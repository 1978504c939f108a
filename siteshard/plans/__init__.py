"""Rules compiled to DataFrame plans and SQL text."""
