"""The experiment workloads, re-expressed on the given tables, with the SQL that checks them."""
