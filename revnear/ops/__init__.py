"""What users do with the answers, beside the queries themselves."""
