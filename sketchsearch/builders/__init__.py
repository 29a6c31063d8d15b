"""Graph builders: tables in, ModelGraph out."""

from . import chat, commerce, session, text, web

BUILDERS = {"commerce": commerce, "web": web, "chat": chat, "text": text, "session": session}

__all__ = ["BUILDERS", "chat", "commerce", "session", "text", "web"]
