"""Model descriptions, statement generation and cost estimates."""
