"""End-to-end pipelines and the experiment grid."""
