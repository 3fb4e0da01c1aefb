"""The experiment workloads and operator queries on the given tables, each with SQL where SQL can say it."""
