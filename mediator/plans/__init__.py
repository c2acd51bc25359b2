"""Problems, searches, sessions and experiment workloads."""
