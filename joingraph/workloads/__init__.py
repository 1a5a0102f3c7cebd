"""The experiment workloads as named queries, and the SQL that checks them."""
