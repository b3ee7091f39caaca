"""Strategy choice, the extractor, experiment workloads and the SQL surface."""
