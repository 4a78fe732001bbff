"""Around the store: hub styles, pipelines, drafts, workflow, access, audit, catalogue and module lifecycle."""
