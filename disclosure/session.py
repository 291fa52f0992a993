"""The single entry point: SQL and tables on behalf of a principal (A8, A9, C4, C10, side doors of §2.I)."""

from __future__ import annotations

import re
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from disclosure import lineage, planner, pullout, rewrite_outer
from disclosure.catalog import MetadataStore
from disclosure.model import PolicyError, Principal, ProtectedTable
from disclosure.rewrite_case import protect, resolve
from disclosure.semantics import discard_all_null
from disclosure.views import Views

_TOKEN = re.compile(r"""'(?:[^'\\]|\\.|'')*'|"(?:[^"\\]|\\.)*"|`(?:[^`]|``)*`|--[^\n]*|/\*.*?\*/|\w+|\s+|.""", re.DOTALL)
#: Nodes of a parsed text that only read; whatever else the parser knows (commands, inserts, scripts, files) is refused.
_READING = {
    "Aggregate", "CTERelationRef", "Deduplicate", "Distinct", "Except", "Expand", "Filter", "Generate", "GlobalLimit", "Intersect", "Join", "LateralJoin", "LimitAll", "LocalLimit",
    "LocalRelation", "Offset", "OneRowRelation", "Pivot", "Project", "Repartition", "RepartitionByExpression", "ResolvedHint", "Sample", "Sort", "SubqueryAlias", "Tail", "Union",
    "UnresolvedHaving", "UnresolvedHint", "UnresolvedInlineTable", "UnresolvedRelation", "UnresolvedSubqueryColumnAliases", "UnresolvedTVFAliases", "UnresolvedTableValuedFunction", "UnresolvedWith",
    "Unpivot", "Window", "WithWindowDefinition",
}
#: Leaves of an analysed query that hold no stored data.
_DATALESS = {"CTERelationRef", "EmptyRelation", "LocalRelation", "OneRowRelation", "Range", "UnionLoopRef"}
_REFUSED = {"input_file_name", "_metadata", "input_file_block_start", "input_file_block_length", "read_files", "current_user", "java_method", "reflect", "try_reflect"}


def _tokens(text: str) -> list[str]:
    return [t for t in _TOKEN.findall(text) if t.strip() and not t.startswith("--") and not t.startswith("/*")]


def split_clause(text: str) -> tuple[str, Principal | None]:
    """Cut a trailing `FOR PURPOSE p RECIPIENT r` off a query; names may be quoted."""
    spans = [(m.group(), m.start()) for m in _TOKEN.finditer(text) if m.group().strip() and not m.group().startswith(("--", "/*"))]
    if spans and spans[-1][0] == ";":
        spans.pop()
    if len(spans) > 5:
        words = [t.lower() for t, _ in spans[-5:]]
        if words[0] == "for" and words[1] == "purpose" and words[3] == "recipient":
            bare = lambda t: t[1:-1] if t[0] in "'\"`" else t
            return text[: spans[-5][1]], Principal(bare(spans[-3][0]), bare(spans[-1][0]))
    return text, None


class EnforcedSession:
    """Queries of one application or principal see protected tables only.

    Every principal gets a private Spark session in which each table name means the protected
    table, so each reference is replaced, wherever it stands. `semantics` is "strict", "table" or
    "query"; `mode` of query semantics is "definition", "prefilter" or "auto". `rewrite` is "case",
    "outer", "view" (the conditional projection, built once a policy version by `Views`), or "auto"
    (the planner's choice for each query, from the `facts` known of each table). `pull` adds
    pulled-out comparisons to the scans. With `barrier` "auto", masks also hold the row filter where
    choices lie outside the row, or where the query's tests do more than compare columns, so that no
    order of evaluation shows a hidden row. `principal_resolver` names the application, or the principal, of a
    query that names neither. Statements that do more than read, and tables that are not
    registered, are refused before anything runs.
    """

    def __init__(
        self, spark: SparkSession, store: MetadataStore, *, semantics: str = "table", rewrite: str = "case", mode: str = "definition", pull: bool = False, empty_projection: str = "all",
        barrier: bool | str = "auto", placeholder: str = "null", facts: dict[str, planner.TableFacts] | None = None, principal_resolver: Callable[[], str | Principal] | None = None,
    ):
        if semantics not in ("strict", "table", "query") or rewrite not in ("case", "outer", "view", "auto") or mode not in ("definition", "prefilter", "auto"):
            raise ValueError("unknown semantics, rewrite or mode")
        self.spark, self.store, self.semantics, self.rewrite, self.mode = spark, store, semantics, rewrite, mode
        self.facts, self.principal_resolver = {k.lower(): v for k, v in (facts or {}).items()}, principal_resolver
        self._views = Views(store, spark)
        self.pull, self.empty_projection, self.barrier, self.placeholder = pull, empty_projection, barrier, placeholder
        self._sessions: dict[tuple, tuple[SparkSession, set[str]]] = {}
        self.audit = None

    # --- principals

    def _who(self, app: str | None, principal: Principal | None) -> tuple[str, Principal]:
        if app is None and principal is None and self.principal_resolver is not None:
            found = self.principal_resolver()
            app, principal = (None, found) if isinstance(found, Principal) else (found, None)
        if app is not None:
            return self.store.principal_of(app)
        if principal is None:
            raise PolicyError("neither application nor principal is given")
        return self.store.policy_for(principal), principal

    # --- entry points

    def sql(self, text: str, app: str | None = None, principal: Principal | None = None) -> DataFrame:
        """Run a query; the principal comes from the application, or from the query's own last clause."""
        text, clause = split_clause(text)
        if clause is not None and app is None:
            principal = clause
        policy_id, who = self._who(app, principal)
        self._guard(text)
        session, views = self._session(policy_id, who)
        for name in self._relations(session, text):
            self._shadow(session, views, policy_id, who, name)
        out = self._checked(session.sql(text), views)
        if self.semantics == "table" and self.barrier == "auto" and not lineage.predicates_are_plain(out):
            out = self._shut(session, text, policy_id, who)
        elif self.rewrite == "outer" and self.semantics == "table":
            out = self._pruned(session, text, out, policy_id, who)
        elif self.pull:
            out = self._pulled(session, text, out, policy_id, who)
        if self.semantics == "query":
            out = self._query(session, text, out, policy_id, who)
        if self.audit is not None:
            self.audit.record(app, who, policy_id, text, lineage.projected_columns(out, set(self.store.tables)), self.store)
        return out

    def table(self, name: str, app: str | None = None, principal: Principal | None = None) -> DataFrame:
        """A protected table for the DataFrame API."""
        policy_id, who = self._who(app, principal)
        session, views = self._session(policy_id, who)
        self._shadow(session, views, policy_id, who, name)
        out = session.table(name)
        return discard_all_null(out) if self.semantics == "query" and self.mode != "prefilter" else out

    def tables(self, app: str | None = None, principal: Principal | None = None) -> list[str]:
        """Names that the principal can query."""
        policy_id, who = self._who(app, principal)
        session, views = self._session(policy_id, who)
        for name in self.store.tables:
            if self.store.tables[name].key or self.semantics != "table":
                self._shadow(session, views, policy_id, who, name)
        return sorted(t.name for t in session.catalog.listTables() if t.name in self.store.tables)

    def explain_policy(self, text: str, app: str | None = None, principal: Principal | None = None) -> DataFrame:
        """Verdict of every column of the tables that a query names."""
        policy_id, who = self._who(app, principal)
        session, _ = self._session(policy_id, who)
        rows = []
        for name in self._relations(session, text):
            table = self._registered(name)
            for c in table.data_columns(table.source(session)):
                rows.append((name, c, self.store.category_of(policy_id, name, c), self.store.column_verdict(policy_id, who, name, c)[0].value))
        return self.spark.createDataFrame(rows, "table_name string, column_name string, category string, verdict string")

    def close(self) -> None:
        for session, views in self._sessions.values():
            for v in views:
                session.catalog.dropTempView(v)
        self._sessions.clear()

    # --- inside

    def _session(self, policy_id: str, who: Principal) -> tuple[SparkSession, set[str]]:
        key = (policy_id, who, self.store.policy_version())
        if key not in self._sessions:
            session = self.spark.newSession()
            session.conf.set("spark.sql.runSQLOnFiles", "false")
            session.conf.set("spark.sql.session.timeZone", self.spark.conf.get("spark.sql.session.timeZone"))
            session.conf.set("spark.sql.shuffle.partitions", self.spark.conf.get("spark.sql.shuffle.partitions"))
            self._sessions[key] = (session, set())
        return self._sessions[key]

    def _registered(self, name: str) -> ProtectedTable:
        table = self.store.tables.get(name.lower())
        if table is None:
            raise PolicyError(f"unknown table {name!r}")
        return table

    def _protected(self, session: SparkSession, policy_id: str, who: Principal, table: ProtectedTable, **more) -> DataFrame:
        semantics = "strict" if self.semantics == "query" else self.semantics
        if semantics == "table" and not table.key:
            raise PolicyError(f"{table.name} has no key for table semantics")
        if self.rewrite == "view" and not more:
            return self._views.get_or_create(table.name, who, policy_id, semantics, session)
        if self.rewrite == "outer" and semantics == "table" and not more:
            return rewrite_outer.protect_table(table, who, store=self.store, spark=session, policy_id=policy_id)
        return protect(table, who, store=self.store, spark=session, policy_id=policy_id, **({"semantics": semantics, "barrier": self.barrier, "placeholder": self.placeholder} | more))

    def _shadow(self, session: SparkSession, views: set[str], policy_id: str, who: Principal, name: str) -> None:
        if name.lower() not in views:
            self._protected(session, policy_id, who, self._registered(name)).createOrReplaceTempView(name.lower())
            views.add(name.lower())

    def _parsed(self, session: SparkSession, text: str):
        """The text as the parser reads it; nothing is resolved or run."""
        return session._jsparkSession.sessionState().sqlParser().parsePlan(text)

    def _relations(self, session: SparkSession, text: str) -> list[str]:
        """Table names that a query refers to, sub-queries included.

        A name stands for a CTE only where that CTE is in scope: in the body of its WITH, and in the
        definitions after it. Everywhere else it is a table's. Any node that does more than read is
        refused here.
        """
        found: list[str] = []

        def walk(node, scope: frozenset[str]) -> None:
            kind = lineage._name(node)
            if kind not in _READING:
                raise PolicyError(f"only queries are allowed, not {kind}")
            if kind == "UnresolvedRelation":
                parts = [node.multipartIdentifier().apply(i) for i in range(node.multipartIdentifier().size())]
                if len(parts) > 1:
                    raise PolicyError(f"only plain table names are allowed, not {'.'.join(parts)}")
                if parts[0].lower() not in scope:
                    found.append(parts[0].lower())
            elif kind == "UnresolvedWith":
                recursive = node.allowRecursion()
                for pair in lineage._list(node.cteRelations()):
                    name = pair._1().lower()
                    walk(pair._2(), scope | {name} if recursive else scope)
                    scope = scope | {name}
            for child in lineage._list(node.children()):
                walk(child, scope)
            for inner in lineage._list(node.subqueries()):
                walk(inner, scope)

        walk(self._parsed(session, text), frozenset())
        return list(dict.fromkeys(found))

    def _checked(self, out: DataFrame, views: set[str]) -> DataFrame:
        """The analysed query, if every stored row in it comes through one of the principal's own views."""

        def walk(node) -> None:
            kind = lineage._name(node)
            if kind == "View" and node.isTempView() and node.desc().identifier().table().lower() in views:
                return
            children = lineage._list(node.children())
            if kind == "View" or not children and kind not in _DATALESS and kind != "WithCTE":
                raise PolicyError(f"a query may read its principal's tables only, not {kind}")
            if kind == "WithCTE":
                children = [*lineage._list(node.cteDefs()), node.plan()]
            for child in [*children, *lineage._list(node.subqueries())]:
                walk(child)

        walk(out._jdf.queryExecution().analyzed())
        return out

    def _guard(self, text: str) -> None:
        """No functions that tell about files or run code, no names made from strings, one statement."""
        words = _tokens(text)
        bare = {w.lower().strip("`") for w in words if w[0] not in "'\""}
        if bare & _REFUSED:
            raise PolicyError(f"not allowed in a protected query: {sorted(bare & _REFUSED)}")
        low = [w.lower() for w in words]
        pairs = set(zip(low, low[1:], strict=False))
        if ("for", "update") in pairs:
            raise PolicyError("protected tables cannot be updated")
        if ("identifier", "(") in pairs:
            raise PolicyError("names must stand in the query as they are")
        if not words or ";" in words[:-1]:
            raise PolicyError("one statement at a time")

    def _shut(self, session: SparkSession, text: str, policy_id: str, who: Principal) -> DataFrame:
        """The query over tables whose masks also hold the row filter, for tests that throw or run code of the user's."""
        other = self._twin(session)
        for name in self._relations(session, text):
            self._protected(other, policy_id, who, self._registered(name), barrier=True).createOrReplaceTempView(name)
        return other.sql(text)

    def _pruned(self, session: SparkSession, text: str, whole: DataFrame, policy_id: str, who: Principal) -> DataFrame:
        """The query again over outer joins of only those categories that it uses anywhere; other columns are null and unread."""
        used = lineage.used_columns(whole, set(self.store.tables))
        other = self._twin(session)
        for name in self._relations(session, text):
            table = self._registered(name)
            rewrite_outer.protect_table(table, who, store=self.store, spark=other, policy_id=policy_id, projected=sorted(used.get(name, ())), whole_schema=True).createOrReplaceTempView(name)
        return other.sql(text)

    def _rewrite_of(self, table: ProtectedTable, policy_id: str, columns: set[str]) -> str:
        """The rewrite of a table under query semantics: the one asked for, or by the planner's choice."""
        if self.rewrite != "auto":
            return self.rewrite
        facts = self.facts.get(table.name.lower())
        return "case" if facts is None else planner.choose_rewrite(facts.of({self.store.category_of(policy_id, table.name, c) for c in columns}), "query")

    def _query(self, session: SparkSession, text: str, over_strict: DataFrame, policy_id: str, who: Principal) -> DataFrame:
        """Query semantics: discard null results, and filter rows first where that agrees, or always in "prefilter" mode."""
        names = set(self.store.tables)
        if self.mode == "definition" or self.mode == "auto" and not lineage.prefilter_is_exact(over_strict, names):
            return discard_all_null(over_strict)
        projected = lineage.projected_columns(over_strict, names)
        if projected is None:
            if self.mode == "prefilter":
                raise PolicyError("cannot tell which columns the query projects")
            return discard_all_null(over_strict)
        other = self._twin(session)
        for name in self._relations(session, text):
            table = self._registered(name)
            if projected.get(name) and self._rewrite_of(table, policy_id, projected[name]) == "outer":
                view = rewrite_outer.protect_query(table, who, store=self.store, spark=other, policy_id=policy_id, projected=[c for c in table.data_columns(table.source(other)) if c in projected[name]])
            else:
                view = self._protected(other, policy_id, who, table, semantics="query", projected=sorted(projected.get(name, ())), empty_projection=self.empty_projection)
            view.createOrReplaceTempView(name)
        out = other.sql(text)
        return out if self.mode == "prefilter" else discard_all_null(out)

    def _pulled(self, session: SparkSession, text: str, plain: DataFrame, policy_id: str, who: Principal) -> DataFrame:
        """The query again over scans that also filter by pulled-out comparisons; the query keeps its own conjuncts."""
        other = self._twin(session)
        scans = {}
        for name in self._relations(session, text):
            table = self._registered(name)
            pulled = pullout.pullable(plain, name)
            got = resolve(table, who, self.store, session, policy_id)
            known = {c for c, (v, _) in got.seen.items() if v.value != "forbid"}
            extra = pullout.scan_filter([p for p in pulled if p[0] in known], {c: x for c, (_, x) in got.seen.items()})
            if extra is not None and not getattr(table.storage, "external", False):
                scans[name] = table.source(other).where(extra)
        if not scans:
            return plain
        for name in self._relations(session, text):
            self._protected(other, policy_id, who, self._registered(name), **({"scan": scans[name]} if name in scans else {})).createOrReplaceTempView(name)
        return other.sql(text)

    def _twin(self, session: SparkSession) -> SparkSession:
        """A further private session with the same settings, for other views of the same names."""
        other = session.newSession()
        for key in ("spark.sql.runSQLOnFiles", "spark.sql.session.timeZone", "spark.sql.shuffle.partitions"):
            other.conf.set(key, session.conf.get(key))
        return other
