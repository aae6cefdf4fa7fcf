"""The registered queries, each with the SQL that says the same where SQL can."""
